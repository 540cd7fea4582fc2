"""Bounds of growth, own tasks of runs, gaps in the workload table."""

import pytest

from netfacility.operators.kernel import Problem
from netfacility.operators.solve import Run, solve_many
from netfacility.plans import queries as plans


def grid(n=12):
    arcs = []
    for x in range(n):
        for y in range(n):
            for dx, dy in ((1, 0), (0, 1)):
                if x + dx < n and y + dy < n:
                    a, b, w = n * x + y, n * (x + dx) + y + dy, 10 + (7 * x + 3 * y) % 5
                    arcs += [(a, b, w), (b, a, w)]
    return arcs


def problem(k, cap, n=12):
    nodes, customers = list(range(n * n)), list(range(0, n * n, 2))
    return Problem(*zip(*grid(n), strict=True), customers, customers, nodes, nodes, [cap] * len(nodes), k)


@pytest.mark.parametrize("matcher", ["exact", "greedy"])
def test_growth_bounded_by_work_is_still_valid(matcher):
    picks, rows, _, facts = problem(36, 2).grow_and_cover(matcher=matcher, max_work=300)
    assert facts["stopped"] == 1 and len(picks) <= 36 and len(rows) == 72
    load = {}
    for _, f, _ in rows:
        load[f] = load.get(f, 0) + 1
    assert max(load.values()) <= 2
    free = problem(40, 4).grow_and_cover()
    bounded = problem(40, 4).grow_and_cover(max_work=10**9)
    assert free[3]["stopped"] == bounded[3]["stopped"] == 0 and sum(r[2] for r in free[1]) == sum(r[2] for r in bounded[1])


def test_every_run_has_a_task_of_its_own(spark):
    inst = plans.example(spark)
    runs = {f"run {i}": Run(inst, m) for i, m in enumerate(["grow_and_cover", "influence", "greedy_fill", "exact", "random", "average_first"])}
    result = solve_many(runs)
    from pyspark.sql import functions as F

    per = result.rows.groupBy(F.spark_partition_id()).agg(F.countDistinct("inst").alias("n")).collect()
    assert len(per) == len(runs) and all(r["n"] == 1 for r in per)
    assert result.objective().count() == len(runs)


def test_buckets_are_consecutive_with_other_columns(spark):
    """The counts need fewer columns than the rows, so the ranges were sampled twice, and not alike."""
    from pyspark.sql import functions as F

    from netfacility.functions.spatial import consecutive_buckets

    rows = spark.range(200_000).select(F.col("id").alias("cust"), (F.col("id") * 7919 % 200_003).alias("hkey"), (F.col("id") % 97).alias("x"))
    got = consecutive_buckets(rows, "hkey", 20_000).select("hkey", "cust", "x", "bucket").collect()
    assert [r["bucket"] for r in sorted(got)] == [i // 20_000 for i in range(200_000)]


def test_gaps_over_an_objective_of_nothing(spark, monkeypatch):
    """Customers on candidates' own nodes cost 0, and so does the main method: no division by it."""
    from netfacility.operators.solve import Instance
    from netfacility.plans import workloads

    arcs, c = spark.createDataFrame(grid(4), "src long, dst long, w long"), spark.createDataFrame([(i, i) for i in (0, 5, 10)], "cust long, node long")
    f = spark.createDataFrame([(i, i, 1) for i in range(16)], "fac long, node long, cap long")
    inst = Instance(arcs, c, f, 3)
    monkeypatch.setattr(workloads, "workload", lambda *a: {"T:a|grow_and_cover": Run(inst), "T:a|influence": Run(inst, "influence"), "T:a|random": Run(inst, "random")})
    rows = {r["method"]: r for r in workloads.quality_table(spark, "", "T").collect()}
    assert rows["grow_and_cover"]["objective"] == 0 == rows["grow_and_cover"]["over_main"]
    assert rows["random"]["objective"] > 0 and rows["random"]["over_main"] is None and rows["random"]["over_curve"] is None
