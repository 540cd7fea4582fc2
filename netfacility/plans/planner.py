"""Choices above Catalyst: which tier solves an instance, whether a side may be broadcast, hub salting, partial top-k."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netfacility.operators.measures import worst_case

KERNEL_ARCS = 5_000_000  # arcs that one task may hold
KERNEL_CUSTOMERS = 20_000
BROADCAST_ROWS = 1_000_000


@dataclass
class Plan:
    tier: str
    arcs: int
    customers: int
    candidates: int
    k: int
    first_prefix: int
    worst: float

    def __str__(self) -> str:
        return f"tier {self.tier}: {self.arcs} arcs, {self.customers} customers, {self.candidates} candidates, k {self.k}; first prefix {self.first_prefix}; worst case {self.worst:.3g} operations"


def plan(inst) -> Plan:
    """Sizes of an instance and the tier that fits: kernel (one task) or distributed."""
    arcs, m, ell = inst.edges.count(), inst.customers.count(), inst.facilities.count()
    tier = "kernel" if arcs <= KERNEL_ARCS and m <= KERNEL_CUSTOMERS else "distributed"
    return Plan(tier, arcs, m, ell, inst.k, min(ell, 8), worst_case(max(m, 1), max(ell, 1), arcs, max(arcs // 2, 2), inst.k))


def join_small(left: DataFrame, right: DataFrame, on, how: str = "inner", rows: int = BROADCAST_ROWS) -> DataFrame:
    """Broadcast the right side only if a count shows at most `rows`; a shuffle join beyond that."""
    small = right.limit(rows + 1).count() <= rows
    return left.join(F.broadcast(right) if small else right.hint("merge"), on, how)


def salt_hubs(frontier: DataFrame, edges: DataFrame, salts: int = 16, hub_degree: int = 1000) -> DataFrame:
    """frontier joined with arcs by src, hubs' arcs dealt over `salts` partitions.

    Only hub rows are replicated; all others keep salt 0.
    """
    deg = edges.groupBy("src").agg(F.count(F.lit(1)).alias("d")).where(F.col("d") > hub_degree).select("src", F.lit(True).alias("hub"))
    e = join_small(edges, deg, "src", "left").withColumn("salt", F.when(F.col("hub"), F.pmod(F.xxhash64("dst"), F.lit(salts)).cast("int")).otherwise(0)).drop("hub")
    f = join_small(frontier.withColumnRenamed("node", "src"), deg, "src", "left")
    f = f.withColumn("salt", F.explode(F.when(F.col("hub"), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0))))).drop("hub")
    return f.join(e, ["src", "salt"]).drop("salt")


def partial_topk(rows: DataFrame, key: str, order: list, k: int) -> DataFrame:
    """The k first rows of every key; cut inside each partition before the shuffle."""
    local = rows.withColumn("_p", F.spark_partition_id())
    local = local.withColumn("_r", F.row_number().over(Window.partitionBy("_p", key).orderBy(*order))).where(F.col("_r") <= k).drop("_r", "_p")
    return local.withColumn("_r", F.row_number().over(Window.partitionBy(key).orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def solve_planned(inst, method: str = "grow_and_cover", **options):
    """The kernel tier where the plan allows it, the distributed loop otherwise."""
    from netfacility.operators.distributed import grow_and_cover
    from netfacility.operators.solve import solve

    if plan(inst).tier == "kernel" or method != "grow_and_cover":
        return solve(inst, method, **options)
    return grow_and_cover(inst, **options)
