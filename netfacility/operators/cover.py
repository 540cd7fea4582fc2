"""Greedy coverage over a distributed match relation: rounds of locally dominant picks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netfacility.plans.runtime import cut


def greedy_cover(match: DataFrame, k: int, last_pick: DataFrame | None = None, max_rounds: int = 1000) -> tuple[DataFrame, DataFrame]:
    """(picks (fac, gain, pick_no), uncovered (cust)) for match (cust, fac): what one-at-a-time greedy picks.

    A candidate whose key (gain, least recently picked, id) beats those of all candidates that share an uncovered customer with it is
    picked at once: gains only fall, and its own can't change before its turn.  A customer keeps only its best
    key, so no pair of candidates is ever formed.  At the end the k best keys stay.
    """
    left = match.select("cust", "fac")
    if last_pick is not None:
        left = left.join(last_pick.select("fac", F.col("iter").alias("used")), "fac", "left")
        left = left.select("cust", "fac", F.coalesce("used", F.lit(-1)).alias("used"))
    else:
        left = left.withColumn("used", F.lit(-1))
    left = cut(left.distinct(), "cover")
    picks = None
    for _ in range(max_rounds):
        key = left.groupBy("fac").agg(F.struct((-F.count(F.lit(1))).alias("g"), F.min("used").alias("u"), F.col("fac").alias("f")).alias("key"))
        rows = left.join(key, "fac")
        best = rows.groupBy("cust").agg(F.min("key").alias("best"))
        wins = rows.join(best, "cust").groupBy("fac").agg(F.bool_and(F.col("key") == F.col("best")).alias("all"), F.first("key").alias("key")).where("all")
        wins = cut(wins.select("fac", "key.g", "key.u"), "cover")
        picks = wins if picks is None else picks.union(wins)
        done = left.join(wins, "fac", "left_semi").select("cust").distinct()
        left = cut(left.join(done, "cust", "left_anti"), "cover")
        if left.isEmpty():
            break
    top = picks.orderBy("g", "u", "fac").limit(k) if picks is not None else left.select("fac", F.lit(0).alias("g"), F.lit(0).alias("u"))
    top = cut(top, "cover")
    from pyspark.sql import Window

    # at most k rows: numbering them in one task is bounded by k
    picked = top.withColumn("pick_no", F.row_number().over(Window.orderBy("g", "u", "fac"))).select("fac", (-F.col("g")).alias("gain"), "pick_no")
    covered = match.join(top, "fac", "left_semi").select("cust").distinct()
    return picked, match.select("cust").distinct().join(covered, "cust", "left_anti")
