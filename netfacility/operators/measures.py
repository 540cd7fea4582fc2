"""Cost and accuracy measures of results and networks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def check(assignment: DataFrame, selection: DataFrame, customers: DataFrame, k: int) -> DataFrame:
    """One row of violation counts, all 0 for a valid result, and the objective."""
    a = customers.select("cust").join(assignment, "cust", "left")
    each = a.groupBy("cust").agg(F.count("fac").alias("n"))
    load = assignment.groupBy("fac").agg(F.count(F.lit(1)).alias("n")).join(selection.select("fac", "cap"), "fac", "left")
    one = each.agg(F.count_if(F.col("n") != 1).alias("not_once"), F.count(F.lit(1)).alias("customers"))
    two = load.agg(F.count_if(F.col("cap").isNull()).alias("not_open"), F.count_if(F.col("n") > F.col("cap")).alias("over_capacity"))
    three = selection.agg(F.greatest(F.count(F.lit(1)) - k, F.lit(0)).alias("over_k"), F.count(F.lit(1)).alias("picks"))
    four = assignment.agg(F.coalesce(F.sum("dist"), F.lit(0)).alias("objective"))
    return one.crossJoin(two).crossJoin(three).crossJoin(four)  # one row each


def objective(assignment: DataFrame) -> DataFrame:
    return assignment.agg(F.sum("dist").alias("objective"), F.count(F.lit(1)).alias("customers"), F.max("dist").alias("farthest"))


def network_stats(edges: DataFrame) -> DataFrame:
    """nodes, arcs, mean_degree, max_degree, mean_weight of nodes with an arc (means rounded to 6 places)."""
    deg = edges.groupBy("src").agg(F.count(F.lit(1)).alias("d"), F.sum("w").alias("w"))
    return deg.agg(
        F.count(F.lit(1)).alias("nodes"), F.sum("d").alias("arcs"), F.round(F.sum("d") / F.count(F.lit(1)), 6).alias("mean_degree"),
        F.max("d").alias("max_degree"), F.round(F.sum("w") / F.sum("d"), 6).alias("mean_weight"),
    )


NETWORK_STATS_SQL = """WITH e AS ({edges}), d AS (SELECT src, count(*) AS d, CAST(sum(w) AS BIGINT) AS w FROM e GROUP BY src)
SELECT count(*) AS nodes, CAST(sum(d) AS BIGINT) AS arcs, round(CAST(sum(d) AS DOUBLE)/count(*), 6) AS mean_degree, max(d) AS max_degree, round(CAST(sum(w) AS DOUBLE)/CAST(sum(d) AS DOUBLE), 6) AS mean_weight FROM d"""


def occupancy(customers: int, picks: DataFrame) -> DataFrame:
    """Share of the selected capacity in use."""
    return picks.agg(F.round(F.lit(customers) / F.sum("cap"), 6).alias("occupancy"))


def feasible_by_component(customers: DataFrame, facilities: DataFrame) -> DataFrame:
    """comp, n_cust, cap_sum, kg (fewest candidates that hold the customers; null: impossible) for (cust, comp), (fac, comp, cap)."""
    size = customers.groupBy("comp").agg(F.count(F.lit(1)).alias("n_cust"))
    w = Window.partitionBy("comp").orderBy(F.desc("cap"), "fac")
    run = facilities.join(size, "comp").withColumn("run", F.sum("cap").over(w.rowsBetween(Window.unboundedPreceding, 0))).withColumn("r", F.row_number().over(w))
    least = run.groupBy("comp").agg(F.min(F.when(F.col("run") >= F.col("n_cust"), F.col("r"))).alias("kg"), F.sum("cap").alias("cap_sum"))
    return size.join(least, "comp", "left").select("comp", "n_cust", F.coalesce("cap_sum", F.lit(0)).alias("cap_sum"), "kg")


def surplus(assignment: DataFrame, selection: DataFrame, components: DataFrame, customers: DataFrame) -> DataFrame:
    """comp, cap_sum, n_cust, p = cap_sum - n_cust."""
    caps = selection.join(components, "node").groupBy("comp").agg(F.sum("cap").alias("cap_sum"))
    need = customers.join(components, "node").groupBy("comp").agg(F.count(F.lit(1)).alias("n_cust"))
    both = need.join(caps, "comp", "full").select("comp", F.coalesce("cap_sum", F.lit(0)).alias("cap_sum"), F.coalesce("n_cust", F.lit(0)).alias("n_cust"))
    return both.withColumn("p", F.col("cap_sum") - F.col("n_cust"))


def round_deltas(trace: DataFrame) -> DataFrame:
    """Trace with the newly covered customers of every round."""
    w = Window.partitionBy("inst").orderBy("iter")
    return trace.withColumn("newly_covered", F.col("covered") - F.coalesce(F.lag("covered").over(w), F.lit(0)))


def worst_case(m: int, ell: int, edges: int, nodes: int, k: int) -> float:
    """Operations of the worst-case model: searches, then matching and covering over m * ell rounds."""
    from math import log2

    return m * edges * log2(max(nodes, 2)) + (m * ell) ** 2 * (log2(ell + m) + k * log2(max(ell, 2)) / max(m, 1)) + (m * ell) * (k * ell * (log2(max(ell, 2)) + m))
