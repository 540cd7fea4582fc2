"""Table functions and SQL functions."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from netfacility.functions.portable import FIRST, PRIME, SALT, SECOND


@udtf(returnType="cx bigint, cy bigint")
class RadiusCells:
    """The nine cells of width r around a point."""

    def eval(self, x: int, y: int, r: int):
        for i in (-1, 0, 1):
            for j in (-1, 0, 1):
                yield x // r + i, y // r + j


@udtf(returnType="subset array<int>")
class KSubsets:
    """All k-subsets of 0 .. n - 1 (tiny n)."""

    def eval(self, n: int, k: int):
        for s in combinations(range(n), k):
            yield (list(s),)


def register(spark: SparkSession) -> None:
    """SQL surface: table functions radius_cells and k_subsets, scalar functions mix_key and grid_cell."""
    spark.udtf.register("radius_cells", RadiusCells)
    spark.udtf.register("k_subsets", KSubsets)
    inner = f"((k + 1 + s * {SALT}) * {FIRST} % {PRIME})"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION mix_key(k BIGINT, s BIGINT) RETURNS BIGINT RETURN (({inner} * {inner} % {PRIME}) * {SECOND} + s) % {PRIME}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION grid_cell(c BIGINT, w BIGINT) RETURNS BIGINT RETURN CAST(floor(c / w) AS BIGINT)")
