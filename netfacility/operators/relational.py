"""Relational operators around the methods that Spark has no single name for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """left with the last `value` of right whose `ts` is not after its own: one union and one window, no range join."""
    a = left.withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_side", F.lit(1))
    b = right.select(key, ts, F.col(value).alias("_v")).withColumn("_side", F.lit(0))
    w = Window.partitionBy(key).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(value, F.last("_v", ignorenulls=True).over(w))
    return both.where("_side = 1").drop("_side", "_v")


def interval_join(points: DataFrame, spans: DataFrame, at: str, start: str, end: str, width: int) -> DataFrame:
    """points inside [start, end] spans, as an equi-join on buckets of `width` and an exact filter."""
    p = points.withColumn("_b", F.floor(F.col(at) / width))
    s = spans.withColumn("_b", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(end) / width))))
    return p.join(s, "_b").where(F.col(at).between(F.col(start), F.col(end))).drop("_b")


def join_selected(pairs: DataFrame, selection: DataFrame) -> DataFrame:
    """Pairs of selected candidates; the selection has k rows, broadcast only if the planner's count allows."""
    from netfacility.plans.planner import join_small

    return join_small(pairs, selection.select("fac"), "fac", "left_semi")


def weighted_choice(rows: DataFrame, mass: str, points: DataFrame) -> DataFrame:
    """rows hit by sampling points (column u in 0 .. total - 1): cumulative sums, then an interval join."""
    w = Window.orderBy("id").rowsBetween(Window.unboundedPreceding, 0)
    cum = rows.withColumn("hi", F.sum(mass).over(w) - 1).withColumn("lo", F.col("hi") - F.col(mass) + 1)
    total = rows.agg(F.sum(mass)).first()[0] or 1
    return interval_join(points, cum.where(F.col(mass) > 0), "u", "lo", "hi", max(1, int(total) // 256))


def compare(left: DataFrame, right: DataFrame) -> DataFrame:
    """Rows of either side that the other lacks, with multiplicity."""
    return left.exceptAll(right).withColumn("side", F.lit("left")).unionByName(right.exceptAll(left).withColumn("side", F.lit("right")))
