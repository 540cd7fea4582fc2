"""Capacitated facility selection over networks, written for Spark DataFrames."""
