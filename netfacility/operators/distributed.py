"""The main method as rounds of distributed operators, for instances that no task can hold.

Per round: neighbours by label propagation, assignment by auction (prefixes double until no dual exceeds a next distance), coverage by
locally dominant picks, growth of the uncovered customers' demands (growth_step at a time, so that rounds stay few).  The driver
sees counts only; picks stay a relation.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netfacility.operators import cover, graph, matching
from netfacility.plans.runtime import cut


@dataclass
class Outcome:
    selection: DataFrame
    assignment: DataFrame
    trace: list


def growth_vector(demand: DataFrame, uncovered: DataFrame, reach: DataFrame, step: int = 1) -> DataFrame:
    """cust, d, exhausted: uncovered customers ask for `step` more, up to the candidates they can reach."""
    mark = uncovered.select("cust", F.lit(True).alias("u"))
    d = demand.join(mark, "cust", "left").join(reach, "cust", "left")
    new = F.when(F.col("u"), F.least(F.col("d") + step, F.coalesce("reach", F.lit(0)))).otherwise(F.col("d")).cast("long")
    return d.select("cust", new.alias("d"), (F.coalesce("u", F.lit(False)) & (new == F.col("d"))).alias("exhausted"))


def top_up(edges: DataFrame, customers: DataFrame, facilities: DataFrame, picks: DataFrame, k: int) -> DataFrame:
    """fac: picks and, in batches, the nearest unused candidates of the farthest customers, until k are held."""
    held = cut(picks.select("fac"), "held")
    while True:
        n = held.count()
        if n >= k:
            return held
        cells = graph.cells(edges, facilities.join(held, "fac", "left_semi")) if n else None
        if cells is None:
            far = customers.withColumn("dist", F.lit(None).cast("long"))
        else:
            far = customers.join(cells.select("node", "dist"), "node", "left")
        spare = facilities.join(held, "fac", "left_anti")
        near = graph.cells(edges, spare).select("node", F.col("owner").alias("fac"))
        ask = far.join(near, "node").groupBy("fac").agg(F.max(F.coalesce("dist", F.lit(1 << 60))).alias("dist"))
        more = ask.orderBy(F.desc("dist"), "fac").limit(max(1, (k - n + 1) // 2)).select("fac")
        grown = cut(held.unionByName(more), "held")
        if grown.count() == n:
            rest = facilities.join(held, "fac", "left_anti").orderBy("fac").limit(k - n).select("fac")
            return cut(held.unionByName(rest), "held")
        held = grown


def least_match(edges: DataFrame, customers: DataFrame, facilities: DataFrame, demand: DataFrame, pairs: DataFrame, frontier: DataFrame, upto: int) -> tuple[DataFrame, DataFrame, DataFrame, int]:
    """(match, pairs, frontier, upto): the least-cost matching over all candidates, from prefixes of the nearest.

    Customers whose dual exceeds their next distance, or who are short of their demand, see twice as many candidates, until
    none of them has anything unseen that could be cheaper.
    """
    while True:
        match, prices = matching.assign(pairs, demand, facilities.select("fac", "cap"))
        match = cut(match, "match")
        short = matching.unmet(demand, match).join(frontier.where("next_dist is not null"), "cust").select("cust")
        open_ = cut(matching.open_customers(matching.duals(match, prices), frontier).union(short).distinct(), "open")
        if open_.isEmpty():
            return match, pairs, frontier, upto
        more = graph.extend_prefix(edges, customers, facilities, upto, open_)
        upto *= 2
        pairs, frontier = (cut(old.join(open_, "cust", "left_anti").unionByName(new), "prefix") for old, new in zip((pairs, frontier), more, strict=True))


def grow_and_cover(inst, growth_step: int = 1, first_prefix: int = 8, max_rounds: int | None = None) -> Outcome:
    """Selection and assignment; components short of capacity raise (repair needs the kernel's component table)."""
    edges, customers, facilities, k = inst.edges, inst.customers, inst.facilities, inst.k
    ell = facilities.count()
    prefix = min(first_prefix, ell)
    pairs, frontier = (cut(x, "prefix") for x in graph.nearest_candidates(edges, customers, facilities, prefix))
    demand = cut(customers.select("cust", F.lit(1).cast("long").alias("d")), "demand")
    last, trace, picks = None, [], None
    for it in itertools.count(1):
        if max_rounds and it > max_rounds:
            raise RuntimeError("growth did not settle")
        match, pairs, frontier, prefix = least_match(edges, customers, facilities, demand, pairs, frontier, prefix)
        picks, uncovered = cover.greedy_cover(match, k, last)
        picks, uncovered = cut(picks, "picks"), cut(uncovered, "uncovered")
        now = picks.select("fac", F.lit(it).alias("iter"))
        last = now if last is None else last.join(now.select("fac"), "fac", "left_anti").unionByName(now)
        last = cut(last, "last")
        n = uncovered.count()
        trace.append((it, customers.count() - n, n))
        if not n:
            break
        seen = pairs.groupBy("cust").agg(F.count(F.lit(1)).alias("seen")).join(frontier, "cust", "left")
        reach = seen.select("cust", F.when(F.col("next_dist").isNull(), F.col("seen")).otherwise(F.col("seen") + growth_step).alias("reach"))
        grown = cut(growth_vector(demand, uncovered, reach, growth_step), "demand")
        if not grown.join(demand.withColumnRenamed("d", "was"), "cust").where("d > was").limit(1).count():
            break
        demand = grown.select("cust", "d")
    held = top_up(edges, customers, facilities, picks, min(k, ell))
    open_ = facilities.join(held, "fac", "left_semi")
    upto = min(64, open_.count())
    near, unseen = (cut(x, "prefix") for x in graph.nearest_candidates(edges, customers, open_, upto))
    one = cut(customers.select("cust", F.lit(1).cast("long").alias("d")), "demand")
    final, _, _, _ = least_match(edges, customers, open_, one, near, unseen, upto)
    if final.count() < customers.count():
        raise ValueError("a component lacks selected capacity: use the kernel tier with repair")
    chosen = open_.join(picks.select("fac", "gain", "pick_no"), "fac", "left").select("fac", "node", "cap", F.col("pick_no").cast("int"), F.coalesce("gain", F.lit(0)).alias("gain"), F.when(F.col("pick_no").isNotNull(), "cover").otherwise("fill").alias("origin"))
    return Outcome(chosen, final, trace)
