"""Networks that are wide or long: few sources, components and bounds in one task."""

import random

from pyspark.sql import functions as F

from netfacility.operators import graph, solve
from netfacility.operators.solve import Instance, Run, solve_many
from netfacility.schemas import CUSTOMERS, EDGES, FACILITIES


def _path(spark, n):
    a = spark.range(n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(2).cast("long").alias("w"))
    return a.unionByName(a.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))


def test_few_candidates_far_away_are_found(spark):
    """A path of 50,001 nodes: label propagation gave up after a thousand arcs of it."""
    edges = _path(spark, 50_001)
    f = spark.createDataFrame([(1, 0, 1), (2, 50_000, 1), (3, 30_000, 1)], FACILITIES)
    c = spark.createDataFrame([(7, 20_000), (8, 49_999)], CUSTOMERS)
    pairs, frontier = graph.nearest_candidates(edges, c, f, 2)
    assert sorted(map(tuple, pairs.select("cust", "fac", "dist", "nn_rank").collect())) == [(7, 1, 40_000, 2), (7, 3, 20_000, 1), (8, 2, 2, 1), (8, 3, 39_998, 2)]
    assert dict(map(tuple, frontier.select("cust", "next_dist").collect())) == {7: 40_000, 8: 39_998}
    owners = graph.cells(edges, f).where("node in (15000, 29999, 40000)").select("node", "owner", "dist")
    assert sorted(map(tuple, owners.collect())) == [(15_000, 1, 30_000), (29_999, 3, 2), (40_000, 2, 20_000)]  # ties: the least owner


def test_one_task_and_propagation_agree(spark, monkeypatch):
    rng = random.Random(5)
    arcs = {(a, b): rng.randint(1, 3) for a, b in (rng.sample(range(40), 2) for _ in range(90))}
    edges = spark.createDataFrame([(a, b, w) for (a, b), w in arcs.items()], EDGES)
    f = spark.createDataFrame([(i, i * 3, 1) for i in range(8)] + [(9, 100, 1)], FACILITIES)
    c = spark.createDataFrame([(i, i) for i in range(0, 40, 2)], CUSTOMERS)

    def found():
        pairs, frontier = graph.nearest_candidates(edges, c, f, 3)
        return [sorted(map(repr, x.collect())) for x in (pairs.select("cust", "fac", "dist", "nn_rank"), frontier.select("cust", "next_dist"), graph.cells(edges, f).select("node", "owner", "dist"))]

    spread = found()
    monkeypatch.setattr(graph, "WIDE_ARCS", 0)
    assert found() == spread


def test_curve_finds_components_and_bound_in_tasks_of_its_own_network(spark, monkeypatch):
    """The components of a path of 3,001 nodes and one pair, without rounds over its arcs; the bound over all candidates comes with the run."""
    monkeypatch.setattr(graph, "components", None)
    pair = spark.createDataFrame([(5_000, 5_001, 3), (5_001, 5_000, 3)], EDGES)
    edges = _path(spark, 3_001).unionByName(pair)
    found = solve.components(edges).groupBy("comp").count().collect()
    assert sorted(map(tuple, found)) == [(0, 3_001), (5_000, 2)]
    nodes = spark.createDataFrame([(n, n * 300, n * 7) for n in (*range(0, 3_001, 100), 5_000, 5_001)], "node long, x long, y long")
    c = spark.createDataFrame([(n, n) for n in range(0, 3_000, 200)] + [(5_001, 5_001)], CUSTOMERS)
    f = spark.createDataFrame([(n, n, 8) for n in range(100, 3_000, 200)] + [(5_000, 5_000, 1)], FACILITIES)
    result = solve_many({"curve": Run(Instance(edges, c, f, 4), "curve_buckets", {"nodes": nodes, "bound": True})})
    assert result.facts.where("fact = 'nearest_bound'").first()["value"] == 15 * 200 + 3
    assert result.selection.count() <= 4 and result.assignment.count() == 16


def test_columns_give_what_rebuilt_matches_give(monkeypatch):
    """Greedy fill without rebuilding its matches, and searches ring by ring: the same picks, assignment, trace and facts."""
    from fixtures_net import problem

    from netfacility.operators import kernel

    rng, solved = random.Random(3), 0
    monkeypatch.setattr(kernel, "few_candidates", lambda *_: False)
    for t in range(60):
        n = rng.randint(5, 50)
        edges = [(i, rng.randrange(i), rng.randint(1, 4)) for i in range(1, n)] + [(*rng.sample(range(n), 2), rng.randint(1, 4)) for _ in range(n)]
        customers = [(i, rng.randrange(n)) for i in range(rng.randint(1, 80 if t % 9 == 0 else 9))]
        facilities = [(f, v, rng.randint(0, 4)) for f, v in enumerate(rng.sample(range(n), rng.randint(2, min(20, n))))]
        k, incremental, found = rng.randint(1, len(facilities)), t % 3 == 0, []
        for words, wide in ((0, 1 << 40), (8, 1 << 40), (8, 0)):
            monkeypatch.setattr(kernel, "WORDS", words)
            monkeypatch.setattr(kernel, "WIDE", wide)
            try:
                picks, rows, trace, facts = problem(edges, customers, facilities, k).greedy_fill(incremental=incremental)
                found.append((picks, rows, [x[:7] for x in trace], facts))
            except kernel.Infeasible:
                found.append(None)
        assert found[0] == found[1] == found[2]
        solved += found[0] is not None
    assert solved > 20


def test_greedy_fill_asks_each_pair_once(monkeypatch):
    """Matches that were rebuilt every round asked for the first pairs again and again."""
    from fixtures_net import problem

    from netfacility.operators import kernel

    asked = [0]
    take = kernel.Matcher._take_nearest
    monkeypatch.setattr(kernel.Matcher, "_take_nearest", lambda self, c: (asked.__setitem__(0, asked[0] + 1), take(self, c))[1])
    edges = [(i, i + 1, 1) for i in range(400)]
    p = problem(edges, [(0, 0), (1, 200), (2, 400)], [(f, f, 1) for f in range(401)], 3)
    _, _, trace, facts = p.greedy_fill(final="exact")
    assert facts["uncovered"] == 0 and asked[0] == 0
    q = problem(edges, [(i, i * 40) for i in range(11)], [(f, f, 6) for f in range(401)], 2)
    _, _, trace, facts = q.greedy_fill(final="exact")
    assert len(trace) > 20 and asked[0] == 0 and facts["pairs"] < 11 * 401


def test_candidates_that_nobody_asks_take_no_room():
    """Every candidate of a wide network had a set of customers of its own."""
    from fixtures_net import problem

    p = problem([(i, i + 1, 1) for i in range(3_000)], [(c, c // 3) for c in range(9)], [(f, f, 2) for f in range(3_001)], 5)
    m = p.matcher()
    assert all(m.match_one(c) for c in range(9))
    assert m.certificate() == 0 and len(m.load) < 30
    assert sum(map(len, m.load.values())) == 9


def test_who_searches(monkeypatch):
    """Thirty picks beside thirty customers' nodes: their searches over the whole network are not worth it where customers search by waves."""
    from types import SimpleNamespace

    from netfacility.operators import kernel

    wide = SimpleNamespace(n=2_160_000)
    assert not kernel.few_candidates(wide, 29, 30) and kernel.few_candidates(wide, 60, 10)
    assert kernel.few_candidates(wide, 5_000, 30)


def test_arcs_come_in_runs_and_both_ways_are_held_once():
    """A network's columns were held three times while it was built, and twice once somebody searched backward."""
    import tracemalloc

    import numpy as np
    import pyarrow as pa

    from netfacility.operators.kernel import Network
    from netfacility.operators.solve import gather, pack

    def sent(arcs):
        batch = pa.RecordBatch.from_pydict({"rec": ["edge"] * len(arcs), **{c: pa.array(x, pa.int64()) for c, x in zip("abc", arcs.T, strict=True)}})
        rows = pa.Table.from_batches(pack([batch.slice(i, 70_000) for i in range(0, len(arcs), 70_000)]))
        return rows.append_column("inst", pa.array(["one"] * len(rows)))

    rng = np.random.default_rng(4)
    for far in (1, 1 << 36):
        one = np.column_stack([rng.integers(0, 3_000, 200_000) * far, rng.integers(0, 3_000, 200_000), rng.integers(1, 9, 200_000)])
        for arcs in (one, np.concatenate([one, one[:, [1, 0, 2]]])):  # sources are spread over the pieces
            runs, flat = Network(*gather(sent(arcs).to_batches(), flat=False)["one"]["edge"]), Network(*arcs.T)
            assert np.array_equal(runs.names, flat.names) and len(runs.forward.to) == len(arcs)
            assert all(sorted(runs.forward[u]) == sorted(flat.forward[u]) and sorted(runs.backward[u]) == sorted(flat.backward[u]) for u in range(0, runs.n, 50))
            assert (runs.backward is runs.forward) == (len(arcs) > len(one))
    node = np.repeat(np.arange(50_000), 12)
    arcs = np.column_stack([node, (node + np.tile([1, 2, 3, 5, 8, 13, -1, -2, -3, -5, -8, -13], 50_000)) % 50_000, np.full(len(node), 7)])
    edges = gather(sent(arcs).to_batches(), flat=False)["one"]["edge"]
    tracemalloc.start()
    net = Network(*edges)
    assert net.backward is net.forward and tracemalloc.get_traced_memory()[0] < 14 * len(arcs)
    tracemalloc.stop()


def test_influence_holds_four_bytes_a_pair(monkeypatch):
    """Distances of eight bytes, held three times, and a flag and a number for every pair beside them."""
    import tracemalloc

    from fixtures_net import problem

    from netfacility.operators import kernel

    edges, customers, found = [(i, i // 2, 1) for i in range(1, 5_000)], [(c, c * 49) for c in range(100)] + [(100, 49)], []
    monkeypatch.setattr(kernel, "AHEAD", 1 << 15)
    for wide in (1 << 40, 0):
        monkeypatch.setattr(kernel, "WIDE", wide)
        p = problem(edges, customers, [(f, f, 101) for f in range(5_000)], 3)
        tracemalloc.start()
        found.append(p.influence())
        most = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
    assert found[0] == found[1] and len(found[0][1]) == 101
    assert most < 10 * 100 * 5_000


def test_rings_hold_a_bit_a_node():
    """Sixty customers held a distance of every node of a network of two million."""
    import tracemalloc

    import numpy as np

    from netfacility.operators.kernel import Network, Rings, Stream

    net = Network(*np.array([(a, b, 3) for i in range(200_000) for a, b in ((i, i + 1), (i + 1, i))]).T)
    fac_of = np.full(net.n, -1, np.int32)
    fac_of[::5_000] = np.arange(len(fac_of[::5_000]))
    tracemalloc.start()
    ring = Rings(net, 70_001, fac_of)
    found = [ring.get(i) for i in range(9)]
    assert tracemalloc.get_traced_memory()[0] < net.n / 2
    tracemalloc.stop()
    stream = Stream(net, 70_001, {n: n // 5_000 for n in range(0, net.n, 5_000)})
    assert found == [stream.get(i) for i in range(9)]


def test_candidates_with_the_same_customers_are_one_row(monkeypatch):
    """The cover read a row of every candidate for each pick, in tens of thousands of rounds."""
    from fixtures_net import problem

    from netfacility.operators import kernel

    rows, cover = [], kernel.Turns.cover
    monkeypatch.setattr(kernel.Turns, "cover", lambda self, *a: (cover(self, *a), rows.append(len(self.bits)))[0])
    p = problem([(i, i + 1, 1) for i in range(3_000)], [(c, c * 300) for c in range(11)], [(f, f, 6) for f in range(3_001)], 2)
    _, _, trace, facts = p.greedy_fill(final="exact")
    assert len(trace) > 100 and facts["pairs"] > 5_000 and facts["uncovered"] == 0
    assert max(rows) < 300


def test_customers_out_of_reach_stay_unplaced(spark):
    """One node without a candidate, and one candidate too small for its island, ended the whole run."""
    from netfacility.plans.queries import _verified

    edges = spark.createDataFrame([(1, 2, 1), (2, 1, 1), (2, 3, 1), (3, 2, 1), (7, 8, 4), (8, 7, 4)], EDGES)
    c = spark.createDataFrame([(10, 1), (11, 1), (12, 3), (13, 5), (14, 5), (15, 7), (16, 7)], CUSTOMERS)
    f = spark.createDataFrame([(1, 2, 4), (2, 3, 1), (3, 8, 1)], FACILITIES)
    inst = Instance(edges, c, f, 2)
    row = _verified(spark, None, {"a": Run(inst, options={"leave": True})}, c).first()
    assert (row["customers"], row["not_once"], row["over_capacity"], row["over_k"], row["above_bound"]) == (7, 3, 0, 0, True)
    result = solve_many({"a": Run(inst, options={"leave": True})})
    assert sorted(map(tuple, result.assignment.select("cust", "fac", "dist").collect())) == [(10, 1, 1), (11, 1, 1), (12, 1, 1), (15, 3, 4)]
    assert result.facts.where("fact = 'unplaced'").first()["value"] == 3
    assert solve_many({"a": Run(inst, options={"raise": False})}).failed.count() == 1


def test_many_sources_search_at_once_in_one_task(spark, monkeypatch):
    """More than 64 sources took rounds of joins over the whole front."""
    rng = random.Random(8)
    arcs = {(a, b): rng.randint(1, 3) for a, b in (rng.sample(range(300), 2) for _ in range(500))}
    edges = spark.createDataFrame([(a, b, w) for (a, b), w in arcs.items()], EDGES)
    s = spark.createDataFrame([(n, i) for i, n in enumerate(rng.sample(range(300), 90))] + [(999, 5)], "node long, owner long")
    spread = sorted(map(tuple, graph.shortest_paths(edges, s).collect()))
    monkeypatch.setattr(graph, "WIDE_ARCS", 0)
    monkeypatch.setattr(graph, "cut", None)
    assert sorted(map(tuple, graph.shortest_paths(edges, s).select("node", "owner", "dist").collect())) == spread
