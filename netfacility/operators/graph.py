"""Distributed graph operators: components, shortest paths, owners, nearest candidates.

All are rounds of joins with partial aggregation over (node, ...) state of a few numbers; the arcs are read again every
round, so cache_net or bucket_net them.  No neighbour list is gathered, so hubs only make more rows, which the map-side
aggregates fold before the shuffle.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netfacility.operators.solve import FEW_SOURCES, ONE_TASK_ARCS, distances_to, nearest_source
from netfacility.plans.runtime import cut

#: Arcs from which on few sources search in one task; below, rounds are few.
WIDE_ARCS = 100_000


def degree(edges: DataFrame) -> DataFrame:
    """node, degree (arcs that leave it)."""
    return edges.groupBy(F.col("src").alias("node")).agg(F.count(F.lit(1)).alias("degree"))


def components(edges: DataFrame, nodes: DataFrame | None = None, max_rounds: int = 60) -> DataFrame:
    """node, comp (least node of its weak component); alternating large and small stars."""
    e = edges.select(F.greatest("src", "dst").alias("u"), F.least("src", "dst").alias("v")).where("u <> v").distinct()
    e = cut(e, "links")
    for _ in range(max_rounds):
        if _is_stars(e):
            break
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
        large = large.union(least.where("m < u").select("u", F.col("m").alias("v"))).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
        e = cut(small.union(least.select("u", F.col("m").alias("v"))).distinct(), "stars")
    else:
        raise RuntimeError("components did not settle")
    found = e.select(F.col("u").alias("node"), F.col("v").alias("comp")).union(e.select("v").distinct().select(F.col("v").alias("node"), F.col("v").alias("comp")))
    if nodes is None:
        return found
    return nodes.select("node").join(found, "node", "left").select("node", F.coalesce("comp", "node").alias("comp"))


def _is_stars(e: DataFrame) -> bool:
    """Whether every u has one v, which is no u itself."""
    ends = e.select(F.col("u").alias("x"), F.lit(1).alias("up"), F.lit(0).alias("root")).union(e.select("v", F.lit(0), F.lit(1)))
    return ends.groupBy("x").agg(F.sum("up").alias("up"), F.max("root").alias("root")).where("up > 1 or (up = 1 and root = 1)").isEmpty()


def core(nodes: DataFrame, edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The largest component (ties: least label)."""
    comp = components(edges, nodes)
    top = comp.groupBy("comp").count().orderBy(F.desc("count"), "comp").limit(1).select("comp")
    keep = cut(comp.join(F.broadcast(top), "comp", "left_semi").select("node"), "core")  # one row
    return nodes.join(keep, "node", "left_semi"), edges.join(keep.select(F.col("node").alias("src")), "src", "left_semi")


def shortest_paths(edges: DataFrame, sources: DataFrame, cutoff: int | None = None, steps: int = 3, max_rounds: int = 500) -> DataFrame:
    """node, owner, dist: the nearest source (ties: least source) of every node reached, over arcs from sources outwards.

    sources: (node, owner).  Only nodes that changed in the last round are relaxed, `steps` arcs ahead per lineage cut.
    Labels take a round every few arcs of the way, and every round joins all of the front: in a wide network that a task holds,
    one task searches from all sources at once.
    """
    if cutoff is None and _held(edges):
        return nearest_source(edges, sources)
    label = F.struct("dist", "owner")
    state = cut(sources.select("node", F.col("owner").cast("long").alias("owner"), F.lit(0).cast("long").alias("dist")), "paths")
    front = state
    for _ in range(max_rounds):
        reach, wave = None, front
        for _ in range(steps):
            wave = wave.join(edges, wave["node"] == edges["src"]).select(F.col("dst").alias("node"), "owner", (F.col("dist") + F.col("w")).alias("dist"))
            if cutoff is not None:
                wave = wave.where(F.col("dist") <= cutoff)
            wave = wave.groupBy("node").agg(F.min(label).alias("l")).select("node", "l.owner", "l.dist")
            reach = wave if reach is None else reach.union(wave)
        new = reach.groupBy("node").agg(F.min(label).alias("n"))
        old = state.select("node", label.alias("o"))
        both = old.join(new, "node", "full").select("node", F.least("o", "n").alias("l"), (F.col("n").isNotNull() & (F.col("o").isNull() | (F.col("n") < F.col("o")))).alias("fresh"))
        both = cut(both.select("node", "l.owner", "l.dist", "fresh"), "paths")
        state, front = both.drop("fresh"), both.where("fresh").drop("fresh")
        if front.isEmpty():
            return state.select("node", "owner", "dist")
    raise RuntimeError("paths did not settle")


def cells(edges: DataFrame, facilities: DataFrame) -> DataFrame:
    """node, owner, dist: network cells of the candidates (distance from a node to its nearest candidate)."""
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
    return shortest_paths(back, facilities.select("node", F.col("fac").alias("owner")))


def nearest_candidates(edges: DataFrame, customers: DataFrame, facilities: DataFrame, upto: int, steps: int = 2, max_rounds: int = 500) -> tuple[DataFrame, DataFrame]:
    """The `upto` nearest candidates of every customer, all at once: (pairs, frontier).

    Every node keeps its `upto` best (dist, fac) labels; labels go backward along arcs.  A node's t nearest candidates are
    among the t nearest of the next node on its path, so nothing else has to travel.  frontier.next_dist bounds
    what a customer has not seen (null: nothing).  Few candidates search one by one, as sources of shortest_paths do.
    """
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
    if _few(edges, facilities):
        known = distances_to(back, facilities.select("node", F.col("fac").alias("owner")), customers, upto)
        return _prefix(customers, cut(known.select("node", F.col("owner").alias("fac"), "dist"), "labels"), upto)
    best = F.row_number().over(Window.partitionBy("node").orderBy("dist", "fac"))

    def top(df: DataFrame) -> DataFrame:
        least = df.groupBy("node", "fac").agg(F.min("dist").alias("dist"))
        return least.withColumn("r", best).where(F.col("r") <= upto).drop("r")

    state = cut(facilities.select("node", "fac", F.lit(0).cast("long").alias("dist")), "labels")
    front = state
    for _ in range(max_rounds):
        reach, wave = state, front
        for _ in range(steps):
            wave = wave.join(back, wave["node"] == back["src"]).select(F.col("dst").alias("node"), "fac", (F.col("dist") + F.col("w")).alias("dist"))
            wave = top(wave)
            reach = reach.unionByName(wave)
        new = cut(top(reach), "labels")
        front = new.join(state, ["node", "fac", "dist"], "left_anti").select("node", "fac", "dist")
        state = new
        if front.isEmpty():
            break
    else:
        raise RuntimeError("labels did not settle")
    return _prefix(customers, state, upto)


def _few(edges: DataFrame, sources: DataFrame) -> bool:
    """Whether the sources are few, and the network wide but held by a task."""
    return sources.limit(FEW_SOURCES + 1).count() <= FEW_SOURCES and _held(edges)


def _held(edges: DataFrame) -> bool:
    return WIDE_ARCS <= edges.count() <= ONE_TASK_ARCS


def _prefix(customers: DataFrame, state: DataFrame, upto: int) -> tuple[DataFrame, DataFrame]:
    """Pairs and frontier from the labels (node, fac, dist) of the customers' nodes."""
    rank = F.row_number().over(Window.partitionBy("cust").orderBy("dist", "fac"))
    pairs = customers.join(state, "node").select("cust", "fac", "dist").withColumn("nn_rank", rank.cast("int"))
    frontier = pairs.groupBy("cust").agg(F.max("dist").alias("d"), F.count(F.lit(1)).alias("n")).select("cust", F.when(F.col("n") >= upto, F.col("d")).alias("next_dist"))
    return pairs, frontier


def extend_prefix(edges: DataFrame, customers: DataFrame, facilities: DataFrame, upto: int, open_customers: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Twice as many neighbours, for the customers still open."""
    return nearest_candidates(edges, customers.join(open_customers.select("cust"), "cust", "left_semi"), facilities, 2 * upto)
