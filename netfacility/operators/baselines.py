"""The curve-bucket baseline as DataFrame operators; the other baselines run in the kernel (solve)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netfacility.functions.spatial import hilbert_key
from netfacility.operators import graph
from netfacility.operators.solve import components, fits_task
from netfacility.plans.runtime import cut

SIDE = 1_000_000


def quota(customers: DataFrame, facilities: DataFrame, k: int) -> DataFrame:
    """comp, n_cust, share: each component's part of k by its customers, at least what its capacities need.

    customers (cust, comp), facilities (fac, comp, cap).  Largest remainders after the floor; one row a component.
    """
    size = customers.groupBy("comp").agg(F.count(F.lit(1)).alias("n_cust"))
    caps = facilities.join(size, "comp").withColumn("run", F.sum("cap").over(Window.partitionBy("comp").orderBy(F.desc("cap"), "fac").rowsBetween(Window.unboundedPreceding, 0)))
    caps = caps.withColumn("r", F.row_number().over(Window.partitionBy("comp").orderBy(F.desc("cap"), "fac")))
    least = caps.groupBy("comp").agg(F.min(F.when(F.col("run") >= F.col("n_cust"), F.col("r"))).alias("kg"), F.count(F.lit(1)).alias("n_fac"))
    total = size.agg(F.sum("n_cust").alias("m"))
    base = size.join(least, "comp").crossJoin(F.broadcast(total))  # one row
    exact = F.col("n_cust") * k
    base = base.withColumn("part", F.least(F.greatest(F.floor(exact / F.col("m")), F.col("kg")), F.col("n_fac"))).withColumn("rest", exact % F.col("m"))
    spare = base.select(F.greatest(F.lit(k) - F.sum("part").over(Window.partitionBy()), F.lit(0)).alias("spare"), *base.columns)
    order = F.row_number().over(Window.orderBy((F.col("part") < F.col("n_fac")).desc(), F.desc("rest"), "comp"))
    spare = spare.withColumn("o", order)
    give = F.when((F.col("o") <= F.col("spare")) & (F.col("part") < F.col("n_fac")), 1).otherwise(0)
    return spare.select("comp", "n_cust", "kg", (F.col("part") + give).cast("long").alias("share"))


def curve_plan(customers: DataFrame, nodes: DataFrame, k: int, order: int = 10) -> DataFrame:
    """cust, x, y, hkey, bucket: customers in curve order, cut in runs of ceil(m / k) (one component)."""
    m = customers.count()
    size = max(1, -(-m // max(1, k)))
    placed = customers.join(nodes.select("node", "x", "y"), "node").withColumn("hkey", hilbert_key(F.col("x"), F.col("y"), order, SIDE))
    from netfacility.functions.spatial import consecutive_buckets

    return consecutive_buckets(placed.select("cust", "x", "y", "hkey"), "hkey", size)


def curve_picks(inst, nodes: DataFrame, order: int = 10, per_component: bool = True, **_) -> DataFrame:
    """fac: the candidate nearest to each bucket's centroid, nearest unused on collision, per component's share of k."""
    comp = None
    if per_component:
        found = getattr(inst.edges, "components_found", None)  # instances of a sweep share their network
        if found is None:
            one_task = components if fits_task(inst.edges) else graph.components
            found = inst.edges.components_found = cut(one_task(inst.edges), "components")
        ends = inst.customers.select("node").union(inst.facilities.select("node")).distinct()
        comp = ends.join(found, "node", "left").select("node", F.coalesce("comp", "node").alias("comp"))
    c = inst.customers.join(nodes.select("node", "x", "y"), "node")
    f = inst.facilities.join(nodes.select("node", "x", "y"), "node")
    if comp is not None:
        c, f = c.join(comp, "node"), f.join(comp, "node")
        share = quota(c.select("cust", "comp"), f.select("fac", "comp", "cap"), inst.k)
    else:
        c, f = c.withColumn("comp", F.lit(0).cast("long")), f.withColumn("comp", F.lit(0).cast("long"))
        share = c.groupBy("comp").agg(F.count(F.lit(1)).alias("n_cust")).withColumn("share", F.lit(inst.k).cast("long"))
    c = c.withColumn("hkey", hilbert_key(F.col("x"), F.col("y"), order, SIDE)).join(F.broadcast(share.select("comp", "n_cust", "share")), "comp")
    rn = F.row_number().over(Window.partitionBy("comp").orderBy("hkey", "cust"))
    c = c.withColumn("bucket", F.floor((rn - 1) / F.ceil(F.col("n_cust") / F.greatest(F.col("share"), F.lit(1)))))
    centre = c.groupBy("comp", "bucket").agg(F.floor(F.avg("x")).cast("long").alias("cx"), F.floor(F.avg("y")).cast("long").alias("cy"))
    centre, f = cut(centre, "centres"), cut(f.select("comp", "fac", "x", "y"), "candidates")

    def pick(centres, table):
        import pyarrow as pa

        rows = centres.sort_by("bucket")
        got = nearest_unused(*(t[c].to_numpy() for t, names in ((rows, ("cx", "cy")), (table, ("x", "y", "fac"))) for c in names))
        return pa.table({"fac": pa.array(got, pa.int64())})

    # a component's candidates are rows of one task, as in the kernel that assigns to the picks; no pair of centre and candidate is formed
    return cut(centre.groupBy("comp").cogroup(f.groupBy("comp")).applyInArrow(pick, "fac long"), "curve")


def nearest_unused(cx, cy, x, y, fac) -> list[int]:
    """Centres in turn take the nearest candidate (ties: least id) that none before took: squares of cells around a centre, wider while a nearer one may lie outside."""
    if not len(fac) or not len(cx):
        return []
    x0, y0 = int(min(x.min(), cx.min())), int(min(y.min(), cy.min()))
    most = int(max(x.max(), cx.max())) - x0, int(max(y.max(), cy.max())) - y0
    width = max(1, int(max(most) / max(1, len(fac) / 8) ** 0.5))
    high = max(most) // width + 1
    cell = (x - x0) // width * high + (y - y0) // width
    order = np.argsort(cell, kind="stable")
    cell, x, y, fac = cell[order], x[order], y[order], fac[order]
    free, got = np.ones(len(fac), bool), []
    for px, py in zip(cx.tolist(), cy.tolist(), strict=True):
        i, j, ring = (px - x0) // width, (py - y0) // width, 1
        while len(got) < len(fac):
            columns = np.arange(max(0, i - ring), min(high - 1, i + ring) + 1) * high
            lo = np.searchsorted(cell, columns + max(0, j - ring))
            hi = np.searchsorted(cell, columns + min(high - 1, j + ring), "right")
            at = np.concatenate([np.arange(a, b) for a, b in zip(lo.tolist(), hi.tolist(), strict=True)])
            at = at[free[at]]
            if len(at):
                d2 = (x[at] - px) ** 2 + (y[at] - py) ** 2
                at, d2 = at[d2 == d2.min()], int(d2.min())
                inside = min(px - x0 - (i - ring) * width, (i + ring + 1) * width - (px - x0), py - y0 - (j - ring) * width, (j + ring + 1) * width - (py - y0))
                if d2 < inside * inside or ring >= high:
                    best = int(at[np.argmin(fac[at])])
                    free[best] = False
                    got.append(int(fac[best]))
                    break
            ring *= 2
    return got
