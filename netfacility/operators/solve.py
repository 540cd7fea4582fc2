"""Instances and whole-instance solving: each run is one partition of one Arrow map stage.

Instances of a sweep run side by side; an instance's relations travel as one tagged relation.  The planner keeps this tier for
instances whose arcs fit a task (see plans.planner); larger ones use the distributed operators.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PACK_DDL = "rec string, n long, a binary, b binary, c binary, d binary"
PACK = 1 << 17  # rows of an instance that travel as one
ONE_TASK_ARCS = 1 << 25  # arcs that a task holds packed, with room to build the network (some 25 bytes an arc)
FEW_SOURCES = 64  # sources whose searches of a whole network follow each other in a task
OUT_DDL = "inst string, rec string, s string, a long, b long, c long, d long, e long, f long, g long, h long, i long"
#: Options of all methods besides their own: `raise` (False: a run that cannot be solved gives a `failed` row), `bound` (True: fact nearest_bound from the same network),
#: `leave` (True: customers for whom their component has no room stay without a candidate, fact unplaced; otherwise they make a run fail).
METHODS = ("grow_and_cover", "greedy_fill", "influence", "random", "average_first", "exact", "assign", "curve_buckets", "bounds")


@dataclass
class Instance:
    """edges (src, dst, w: every arc), customers (cust, node), facilities (fac, node, cap), k."""

    edges: DataFrame
    customers: DataFrame
    facilities: DataFrame
    k: int

    def tagged(self) -> DataFrame:
        e = self.edges.select(F.lit("edge").alias("rec"), F.col("src").cast("long").alias("a"), F.col("dst").cast("long").alias("b"), F.col("w").cast("long").alias("c"))
        c = self.customers.select(F.lit("cust").alias("rec"), F.col("cust").cast("long").alias("a"), F.col("node").cast("long").alias("b"), F.lit(0).cast("long").alias("c"))
        f = self.facilities.select(F.lit("fac").alias("rec"), F.col("fac").cast("long").alias("a"), F.col("node").cast("long").alias("b"), F.col("cap").cast("long").alias("c"))
        return e.unionByName(c).unionByName(f)


def pack(batches):
    """Rows (rec, a, b, c) as few rows of whole columns, four or eight bytes a number: a network passes to its task at a tenth of the cost.

    Arcs go in runs of one source: a then names each source once, and d tells how many arcs it has.
    """
    from netfacility.operators.kernel import compact

    held: dict = {}

    def packed(kind):
        columns = [compact(np.concatenate(x)) for x in zip(*held.pop(kind), strict=True)]
        n, runs = len(columns[0]), np.zeros(0, np.int32)
        if kind == "edge":
            order = np.argsort(columns[0], kind="stable")
            src, *rest = (c[order] for c in columns)
            first = np.flatnonzero(np.concatenate([[True], src[1:] != src[:-1]]))
            columns, runs = [src[first], *rest], np.diff(np.append(first, n)).astype(np.int32)
        return pa.RecordBatch.from_pydict({"rec": pa.array([kind]), "n": pa.array([n], pa.int64()), **{c: pa.array([x.tobytes()], pa.binary()) for c, x in zip("abcd", [*columns, runs], strict=True)}})

    for batch in batches:
        for kind in pc.unique(batch["rec"]).to_pylist():
            rows = batch.filter(pc.equal(batch["rec"], kind))
            held.setdefault(kind, []).append([rows[c].to_numpy(zero_copy_only=False) for c in "abc"])
            if sum(len(x[0]) for x in held[kind]) >= PACK:
                yield packed(kind)
    for kind in list(held):
        yield packed(kind)


@dataclass
class Run:
    instance: Instance
    method: str = "grow_and_cover"
    options: dict = field(default_factory=dict)


class Result:
    """Relations of one or more runs; each has a column inst."""

    def __init__(self, rows: DataFrame):
        self.rows = rows
        pick = rows.where("rec = 'pick'")
        self.selection = pick.select("inst", F.col("a").alias("fac"), F.col("b").alias("node"), F.col("c").alias("cap"), F.col("d").cast("int").alias("pick_no"), F.col("e").alias("gain"), F.col("s").alias("origin"))
        self.assignment = rows.where("rec = 'assign'").select("inst", F.col("a").alias("cust"), F.col("b").alias("fac"), F.col("c").alias("dist"))
        names = ("iter", "covered", "uncovered", "new_pairs", "rewired", "pairs_total", "augmentations", "match_us", "cover_us")
        self.trace = rows.where("rec = 'trace'").select("inst", *[F.col(c).alias(n) for c, n in zip("abcdefghi", names, strict=True)])
        self.facts = rows.where("rec = 'fact'").select("inst", F.col("s").alias("fact"), F.col("a").alias("value"))
        self.failed = rows.where("rec = 'failed'").select("inst", F.col("s").alias("reason"))

    def objective(self) -> DataFrame:
        return self.assignment.groupBy("inst").agg(F.sum("dist").alias("objective"), F.count(F.lit(1)).alias("assigned"))


def _out(name: str, rows: list[tuple]) -> pa.Table:
    cols = list(zip(*[(name, *r, *[None] * (11 - len(r))) for r in rows], strict=True)) if rows else [[]] * 12
    kinds = [pa.string()] * 3 + [pa.int64()] * 9
    return pa.table([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=[x.split()[0] for x in OUT_DDL.split(", ")])


def gather(batches, flat: bool = True) -> dict[str, dict[str, list]]:
    """Columns a, b, c by run and kind of row, taken from each batch as it comes: a network's rows are never held as Arrow.

    flat=False: arcs stay in Runs, as a network takes them, with nothing in place of the other two columns.
    """
    from netfacility.operators.kernel import Runs

    held: dict = {}

    def numbers(column, n):
        return np.frombuffer(column, np.int32 if column.size == 4 * n else np.int64)

    for batch in batches:
        for row in range(batch.num_rows):
            name, kind, n = (batch[c][row].as_py() for c in ("inst", "rec", "n"))
            parts = held.setdefault(name, {"edge": Runs(), **{k: [[], [], []] for k in ("cust", "fac", "near")}})[kind]
            a, b, c, d = (batch[x][row].as_buffer() for x in "abcd")
            if kind == "edge":
                counts = numbers(d, d.size // 4)
                parts.add(numbers(a, len(counts)), counts, numbers(b, n), numbers(c, n))
            else:
                for part, column in zip(parts, (a, b, c), strict=True):
                    part.append(numbers(column, n).copy())
    for kinds in held.values():
        for kind, parts in kinds.items():
            if kind == "edge":
                kinds[kind] = parts.columns() if flat else [parts, None, None]
            else:
                kinds[kind] = [np.concatenate(x) if x else np.zeros(0, np.int64) for x in parts]
    return held


def _sent(edges: DataFrame, ends: DataFrame | None = None) -> DataFrame:
    """The arcs and the named ends (rec, a, b) of a network, packed, in one partition."""
    rows = edges.select(F.lit("edge").alias("rec"), F.col("src").cast("long").alias("a"), F.col("dst").cast("long").alias("b"), F.col("w").cast("long").alias("c"))
    if ends is not None:
        rows = rows.unionByName(ends.withColumn("c", F.lit(0).cast("long")))
    packed = rows.mapInArrow(pack, PACK_DDL)
    return packed.select(F.lit("one").alias("inst"), "*").repartition(1)


def _blocks(rows: int, *columns, size: int = 1 << 17):
    for i in range(0, rows, size):
        yield pa.RecordBatch.from_pydict({name: pa.array(column[i : i + size], pa.int64()) for name, column in columns})


def fits_task(edges: DataFrame) -> bool:
    return edges.count() <= ONE_TASK_ARCS


def components(edges: DataFrame) -> DataFrame:
    """node, comp (least node of its weak component) of every node with an arc, for networks that a task holds."""

    def kernel(batches):
        from netfacility.operators.kernel import Network

        for part in gather(batches, flat=False).values():
            columns = part.pop("edge")
            net = Network(*columns, spend=True)
            columns.clear()
            yield from _blocks(net.n, ("node", net.names), ("comp", net.names[net.components()]))

    return _sent(edges).mapInArrow(kernel, "node long, comp long")


def distances_to(edges: DataFrame, sources: DataFrame, nodes: DataFrame | None = None, upto: int | None = None) -> DataFrame:
    """node, owner, dist: shortest distances to the nodes (None: all of the network) from the few sources (owner, node), over arcs outwards.

    upto: a node's nearest sources only (ties: least owner).
    """
    ends = sources.select(F.lit("fac").alias("rec"), F.col("owner").cast("long").alias("a"), F.col("node").cast("long").alias("b"))
    every = nodes is None
    if not every:
        n = F.col("node").cast("long")
        ends = ends.unionByName(nodes.select(F.lit("cust").alias("rec"), n.alias("a"), n.alias("b")).distinct())

    def kernel(batches):
        from netfacility.operators.kernel import Network

        for part in gather(batches, flat=False).values():
            columns, (owner, at), targets = part.pop("edge"), part["fac"][:2], part["cust"][1]
            order = np.argsort(owner, kind="stable")
            owner, at = owner[order].astype(np.int64), at[order].astype(np.int64)
            net = Network(*columns, np.concatenate([at, targets]), spend=True)
            columns.clear()
            place = np.arange(net.n) if every else net.at(targets)
            keep = min(len(owner), upto or len(owner))
            far = np.iinfo(np.int64).max
            best, who = np.full((keep, len(place)), far), np.full((keep, len(place)), -1, np.int64)
            for name, s in zip(owner.tolist(), net.at(at).tolist(), strict=True):
                d = net.between([s], place)[0]
                net.forget()
                d[d < 0] = far
                mine = np.full(len(place), name)
                for row in range(keep):
                    less = (d < best[row]) | ((d == best[row]) & (mine < who[row]))
                    best[row, less], d[less] = d[less], best[row, less]
                    who[row, less], mine[less] = mine[less], who[row, less]
            reached = (who >= 0).ravel()
            yield from _blocks(int(reached.sum()), ("node", np.tile(net.names[place], keep)[reached]), ("owner", who.ravel()[reached]), ("dist", best.ravel()[reached]))

    return _sent(edges, ends).mapInArrow(kernel, "node long, owner long, dist long")


def nearest_source(edges: DataFrame, sources: DataFrame) -> DataFrame:
    """node, owner, dist: the nearest of any number of sources (owner, node) for every node, over arcs outwards (ties: least owner), for networks that a task holds."""
    ends = sources.select(F.lit("fac").alias("rec"), F.col("owner").cast("long").alias("a"), F.col("node").cast("long").alias("b"))

    def kernel(batches):
        from netfacility.operators.kernel import Network

        for part in gather(batches, flat=False).values():
            columns, (owner, at) = part.pop("edge"), part["fac"][:2]
            net = Network(*columns, at, spend=True)
            columns.clear()
            dist, who = net.nearest(net.at(at), owner.astype(np.int64))
            reached = who >= 0
            yield from _blocks(int(reached.sum()), ("node", net.names[reached]), ("owner", who[reached]), ("dist", dist[reached]))

    return _sent(edges, ends).mapInArrow(kernel, "node long, owner long, dist long")


def run_one(part: dict[str, list], method: str, k: int, options: dict, name: str) -> pa.Table:
    import time

    from netfacility.operators.kernel import Infeasible, Problem

    edges = part.pop("edge")
    began = time.perf_counter()
    options = dict(options)
    check, bound, leave = options.pop("raise", True), options.pop("bound", False), options.pop("leave", False)
    rows: list[tuple] = []
    try:
        p = Problem(*edges, part["cust"][0], part["cust"][1], *part["fac"], k, spend=True)
        edges.clear()
        unplaced = p.leave_out() if leave else 0
        trace, facts = [], {}
        if method == "grow_and_cover":
            picks, assigned, trace, facts = p.grow_and_cover(**options)
        elif method == "greedy_fill":
            picks, assigned, trace, facts = p.greedy_fill(**options)
        elif method == "average_first":
            picks, assigned, trace, facts = p.average_first(**options)
        elif method in ("influence", "random"):
            picks, assigned, gap = getattr(p, method)(**options)
            facts = {"final_gap": gap}
        elif method == "assign":  # all given candidates are open
            picks, assigned, gap = p.finish([(f, 0, "given") for f in range(len(p.fac))])
            facts = {"final_gap": gap}
        elif method == "exact":
            found = p.exact(**options)
            if found is None:
                return _out(name, [("failed", "time limit")])
            picks, assigned = [(f, 0, "exact") for f in found[0]], found[1]
        elif method == "bounds":
            asked = options.pop("only", ("nearest_bound", "lagrange_bound"))  # the second needs all distances
            return _out(name, [("fact", b, getattr(p, b)()) for b in asked])
        else:
            raise ValueError(f"unknown method {method}")
    except Infeasible as e:
        if check:
            raise
        return _out(name, [("failed", str(e))])
    for no, (f, gain, origin) in enumerate(picks, 1):
        rows.append(("pick", origin, int(p.fac[f]), int(p.net.names[p.fac_node[f]]), p.cap[f], no, gain))
    rows += [("assign", None, int(p.cust[c]), int(p.fac[f]), int(d)) for c, f, d in assigned]
    rows += [("trace", None, *map(int, t)) for t in trace]
    if leave:
        facts["unplaced"] = unplaced
    facts["micros"] = int((time.perf_counter() - began) * 1e6)
    if bound:
        facts["nearest_bound"] = p.nearest_bound(part["near"][1])
    rows += [("fact", n, int(v)) for n, v in facts.items()]
    return _out(name, rows)


def _slots(spark, n: int) -> list[int]:
    """n numbers that hash partitioning deals to n different partitions, so that every run has a task of its own."""
    ids = spark.range(20 * n + 100).groupBy(F.pmod(F.hash("id"), F.lit(n)).alias("to")).agg(F.min("id").alias("id"))
    found = [r["id"] for r in ids.collect()]
    return found + list(range(n - len(found)))  # a partition that no number meets leaves two runs together


def solve_many(runs: dict[str, Run]) -> Result:
    """Solve several instances, each in a task of its own."""
    for r in runs.values():
        if r.method not in METHODS:
            raise ValueError(f"unknown method {r.method}")
    spec, rows = {}, None
    slots = _slots(next(iter(runs.values())).instance.edges.sparkSession, len(runs)) if runs else []
    for name, r in runs.items():
        inst, method, options = r.instance, r.method, dict(r.options)
        if method == "curve_buckets":
            from netfacility.operators.baselines import curve_picks

            nodes = options.pop("nodes")
            picks = curve_picks(inst, nodes, **options)
            near = inst.facilities if options.get("bound") else None  # the bound is over all candidates, not the picks alone
            inst = Instance(inst.edges, inst.customers, inst.facilities.join(picks.select("fac"), "fac", "left_semi"), inst.k)
            method, options = "assign", {o: options[o] for o in ("raise", "bound") if o in options}
        spec[name] = (method, int(inst.k), options)
        tagged = inst.tagged()
        if r.method == "curve_buckets" and near is not None:
            tagged = tagged.unionByName(near.select(F.lit("near").alias("rec"), F.col("fac").cast("long").alias("a"), F.col("node").cast("long").alias("b"), F.lit(0).cast("long").alias("c")))
        tagged = tagged.mapInArrow(pack, PACK_DDL)
        tagged = tagged.select(F.lit(name).alias("inst"), "*", F.lit(slots[len(spec) - 1]).cast("long").alias("slot"))
        rows = tagged if rows is None else rows.unionByName(tagged)

    def kernel(batches):
        held = gather(batches, flat=False)
        while held:
            name, part = held.popitem()
            yield from run_one(part, *spec[name], name).to_batches()

    out = rows.repartition(len(runs), "slot").drop("slot").mapInArrow(kernel, OUT_DDL)
    out = out.persist()
    out.count()  # solved here, once: readers of a lazy result may each start the same tasks, and runs of two results would meet on an executor
    return Result(out)


def solve(instance: Instance, method: str = "grow_and_cover", **options) -> Result:
    return solve_many({"one": Run(instance, method, options)})
