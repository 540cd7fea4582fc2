"""Plane geometry on integer columns: curve keys, cells, centroids, nearest targets by rings of cells."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netfacility.plans.runtime import cut


def hilbert_key(x: Column, y: Column, order: int, side: int) -> Column:
    """Place along the Hilbert curve of 2^order by 2^order cells over a square of `side` (codegen columns only)."""
    n = 1 << order
    clamp = lambda c: F.least(F.greatest(F.floor(c.cast("long") * n / F.lit(side)).cast("long"), F.lit(0)), F.lit(n - 1))
    state = F.struct(clamp(x).alias("x"), clamp(y).alias("y"), F.lit(0).cast("long").alias("d"))

    def step(s, half):
        rx, ry = (s["x"].bitwiseAND(half) > 0).cast("long"), (s["y"].bitwiseAND(half) > 0).cast("long")
        d = s["d"] + half * half * (F.lit(3) * rx).bitwiseXOR(ry)
        fx = F.when((ry == 0) & (rx == 1), F.lit(n - 1) - s["x"]).otherwise(s["x"])
        fy = F.when((ry == 0) & (rx == 1), F.lit(n - 1) - s["y"]).otherwise(s["y"])
        return F.struct(F.when(ry == 0, fy).otherwise(fx).alias("x"), F.when(ry == 0, fx).otherwise(fy).alias("y"), d.alias("d"))

    return F.aggregate(F.array(*[F.lit(1 << b).cast("long") for b in range(order - 1, -1, -1)]), state, step, lambda s: s["d"])


def hilbert_sql(x: str, y: str, order: int, side: int) -> str:
    """The same key for DuckDB: a fold over the bits, from the top."""
    n = 1 << order
    at = lambda c: f"least(greatest(CAST(floor(CAST({c} AS BIGINT)*{n}/CAST({side} AS DOUBLE)) AS BIGINT),0),{n - 1})"
    one = f"((s.x // (1 << CAST(b AS BIGINT))) & 1)"
    two = f"((s.y // (1 << CAST(b AS BIGINT))) & 1)"
    fx = f"(CASE WHEN {two}=0 AND {one}=1 THEN {n - 1}-s.x ELSE s.x END)"
    fy = f"(CASE WHEN {two}=0 AND {one}=1 THEN {n - 1}-s.y ELSE s.y END)"
    bits = f"[{', '.join('{x: CAST(' + str(b) + ' AS BIGINT), y: CAST(0 AS BIGINT), d: CAST(0 AS BIGINT)}' for b in range(order - 1, -1, -1))}]"
    step = f"{{x: CASE WHEN {two}=0 THEN {fy} ELSE {fx} END, y: CASE WHEN {two}=0 THEN {fx} ELSE {fy} END, d: s.d + (1 << CAST(b AS BIGINT))*(1 << CAST(b AS BIGINT))*xor(3*{one}, {two})}}".replace("CAST(b AS BIGINT)", "e.x")
    return f"list_reduce({bits}, lambda s, e: {step}, {{x: {at(x)}, y: {at(y)}, d: CAST(0 AS BIGINT)}}).d"


def cell(c: Column, width: int) -> Column:
    return F.floor(c.cast("long") / F.lit(width)).cast("long")


def sqdist(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def centroid(points: DataFrame, key: str) -> DataFrame:
    """Floored mean place of every group: (key, x, y, n)."""
    return points.groupBy(key).agg(F.floor(F.sum("x") / F.count("x")).cast("long").alias("x"), F.floor(F.sum("y") / F.count("y")).cast("long").alias("y"), F.count(F.lit(1)).alias("n"))


def nearest_ring(points: DataFrame, targets: DataFrame, width: int, rings: int = 1) -> DataFrame:
    """(id, target, d2): for points (id, x, y) the nearest target (target, tx, ty) found within `rings` rings of cells.

    A target at most rings * width away is never missed, so a row whose d2 is within (rings * width)^2 is exact; points
    that find nothing that near are to be asked again with a larger width.
    """
    around = F.explode(F.sequence(F.lit(-rings), F.lit(rings)))
    spread = points.withColumn("_dx", around).withColumn("_dy", around).withColumn("_cx", cell(F.col("x"), width) + F.col("_dx")).withColumn("_cy", cell(F.col("y"), width) + F.col("_dy"))
    placed = targets.withColumn("_cx", cell(F.col("tx"), width)).withColumn("_cy", cell(F.col("ty"), width))
    both = spread.join(placed, ["_cx", "_cy"]).withColumn("d2", sqdist(F.col("x"), F.col("y"), F.col("tx"), F.col("ty")))
    best = both.groupBy("id").agg(F.min(F.struct("d2", "target")).alias("b"))
    return best.select("id", F.col("b.target").alias("target"), F.col("b.d2").alias("d2")).where(F.col("d2") <= (rings * width) ** 2)


def nearest_targets(points: DataFrame, targets: DataFrame, side: int, n_targets: int) -> DataFrame:
    """Exact nearest target of every point: rings of growing cells, asked again only for points still open."""
    width = max(1, int(side / max(1, n_targets) ** 0.5))
    found, open_ = None, points
    while True:
        part = nearest_ring(open_, targets, width)
        found = part if found is None else found.unionByName(part)
        if width >= 2 * side:
            return found
        open_ = points.join(found.select("id"), "id", "left_anti")
        if open_.isEmpty():
            return found
        width *= 4


def consecutive_buckets(rows: DataFrame, order: str, size: int) -> DataFrame:
    """`rows` with bucket = (place in the order) div size, without a one-partition window.

    Range partitions are counted, their offsets are summed (one row a partition), and rows are numbered inside.  The ranges
    are cut first: planned twice, with other columns, they would be sampled twice, and not alike.
    """
    ranged = cut(rows.repartitionByRange(F.col(order), F.col("cust")).withColumn("_part", F.spark_partition_id()), "ranges")
    within = Window.partitionBy("_part").orderBy(order, "cust")
    numbered = ranged.withColumn("_n", F.row_number().over(within))
    counts = numbered.groupBy("_part").agg(F.count(F.lit(1)).alias("_c"), F.min(F.struct(order, "cust")).alias("_lo"))
    offsets = counts.select("_part", F.coalesce(F.sum("_c").over(Window.orderBy("_lo").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    return numbered.join(offsets, "_part").withColumn("bucket", F.floor((F.col("_before") + F.col("_n") - 1) / F.lit(size)).cast("long")).drop("_part", "_n", "_before")
