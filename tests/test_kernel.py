"""The kernel against hand-made instances, enumeration and its own certificates."""

import random

import pytest
from fixtures_net import F1_CUSTOMERS, F1_EDGES, F1_FACILITIES, F3_CUSTOMERS, F3_EDGES, F3_FACILITIES, F4_EDGES, both, problem

from netfacility.operators.kernel import Infeasible, Matcher, Network, fill_to_k, greedy_cover, repair


def test_worked_example_is_optimal():
    p = problem(F1_EDGES, F1_CUSTOMERS, F1_FACILITIES, 2)
    log = []
    picks, rows, trace, facts = p.grow_and_cover(rounds_log=log)
    assert sorted(int(p.fac[f]) for f, _, _ in picks) == [12, 16]
    assert sum(r[2] for r in rows) == 16
    assert [sorted(x[0]) for x in log] == [[11, 13], [12, 15], [12, 16]]
    assert facts["final_gap"] == 0 and facts["matching_gap"] == 0


def test_worked_example_with_injected_ties():
    p = problem(F1_EDGES, F1_CUSTOMERS, F1_FACILITIES, 2)
    # first round: the fourth and fifth candidate; then least recently used, lowest id
    log = []
    order = {3: 0, 4: 1, 1: 2, 5: 3, 0: 4, 2: 5}
    _, rows, trace, facts = p.grow_and_cover(order=order, rounds_log=log)
    assert sorted(log[0][0]) == [14, 15] and log[0][1] == [3, 4]
    assert sum(r[2] for r in rows) == 16


def test_exact_references_agree():
    p = problem(F1_EDGES, F1_CUSTOMERS, F1_FACILITIES, 2)
    assert p.exact("enumerate")[2] == p.exact("branch")[2] == 16
    for k in (3, 4):
        q = problem(F1_EDGES, F1_CUSTOMERS, F1_FACILITIES, k)
        assert q.exact("enumerate")[2] == q.exact("branch")[2]


def test_rewiring_beats_taking_the_nearest():
    net = Network(*zip(*both(F1_EDGES), strict=True))
    cust, fac = net.at([1, 2, 3, 4]).tolist(), net.at([12, 15]).tolist()
    costs = {}
    for method in ("exact", "greedy"):
        m = Matcher(net, cust, fac, [2, 2], method=method)
        assert all(m.match_one(c) for c in range(4))
        costs[method] = m.cost()
    assert costs["exact"] <= costs["greedy"]


def _random_problem(rng, uniform=False):
    n = rng.randint(5, 14)
    edges = [(i, rng.randrange(i), rng.randint(1, 9)) for i in range(1, n)] + [(*rng.sample(range(n), 2), rng.randint(1, 9)) for _ in range(n)]
    customers = [(i, rng.randrange(n)) for i in range(rng.randint(1, 6))]
    nodes = rng.sample(range(n), rng.randint(2, min(6, n)))
    facilities = [(f, v, 3 if uniform else rng.randint(1, 4)) for f, v in enumerate(nodes)]
    return edges, customers, facilities, rng.randint(1, len(facilities))


@pytest.mark.parametrize("pruning", ["local", "global", "none"])
def test_matching_cost_is_least_and_certified(pruning):
    from itertools import product

    rng = random.Random(5)
    for _ in range(60):
        edges, customers, facilities, _ = _random_problem(rng)
        p = problem(edges, customers, facilities, len(facilities))
        m = p.matcher(pruning)
        ok = all(m.match_one(c) for c in range(len(customers)))
        d = p.distance_matrix()
        best = min((sum(d[c][f] for c, f in enumerate(pick)) for pick in product(range(len(facilities)), repeat=len(customers)) if all(pick.count(f) <= p.cap[f] for f in pick)), default=None)
        assert ok == (best is not None)
        if ok:
            assert m.cost() == best and m.certificate() == 0
            assert m.pairs <= len(customers) * len(facilities)


def test_main_method_is_valid_and_never_beats_the_optimum():
    rng = random.Random(8)
    ratios = []
    for _ in range(60):
        p = problem(*_random_problem(rng))
        try:
            picks, rows, _, facts = p.grow_and_cover()
        except Infeasible:
            continue
        assert len(picks) == min(p.k, len(p.fac)) and facts["final_gap"] == 0
        load = {}
        for _, f, _ in rows:
            load[f] = load.get(f, 0) + 1
        assert all(n <= p.cap[f] for f, n in load.items()) and len(rows) == len(p.cust)
        best = p.exact("enumerate")[2]
        cost = sum(r[2] for r in rows)
        assert cost >= best and p.nearest_bound() <= best and p.lagrange_bound() <= best
        assert p.exact("branch")[2] == best
        ratios.append(cost / best if best else 1)
    assert len(ratios) > 20 and sum(ratios) / len(ratios) < 1.25


def test_options_give_valid_results():
    rng = random.Random(11)
    for _ in range(15):
        args = _random_problem(rng)
        for options in ({"growth": "all"}, {"tie": "arbitrary"}, {"pruning": "global"}, {"pruning": "none"}, {"fill_rule": "most_attempts"}, {"repair_rule": "plain"}, {"matcher": "greedy"}, {"matcher": "greedy", "incremental": False}, {"max_rounds": 1}):
            try:
                picks, rows, _, _ = problem(*args).grow_and_cover(**options)
            except Infeasible:
                break
            assert len(rows) == len(args[1])
        else:
            for method in ("influence", "random", "average_first"):
                assert len(getattr(problem(*args), method)()[1]) == len(args[1])


def test_cover_counts_marginal_gains():
    match = [{1, 2, 3}, {3, 4}, {4, 5}, {5}]
    picks, uncovered = greedy_cover(match, 2, {})
    assert [f for f, _ in picks] == [0, 2] and not uncovered
    assert len(greedy_cover(match, 4, {})[0]) == 2
    assert greedy_cover(match, 0, {}) == ([], {1, 2, 3, 4, 5})
    assert greedy_cover([{1}, {1}], 1, {0: 3})[0] == [(1, 1)]
    assert greedy_cover([{1}, {1}], 1, {0: 3}, tie="arbitrary")[0] == [(0, 1)]


def test_repair_sequences():
    comp, cap, need, kg = [0, 0, 1, 1, 2, 2], [1, 2, 1, 3, 5, 2], {0: 2, 1: 3, 2: 1}, {0: 1, 1: 1, 2: 1}
    log = []
    assert sorted(repair(comp, cap, need, kg, [0, 4, 5], "plain", log)) == [1, 3, 4]
    assert log == [(5, 3), (4, 1), (0, 4)]
    log = []
    assert sorted(repair(comp, cap, need, kg, [0, 4, 5], "guarded", log)) == [1, 3, 4]
    assert log == [(5, 3), (0, 1)]
    assert repair([0, 1, 1], [1, 1, 2], {1: 2}, {1: 1}, [1], "guarded") == [2]
    assert repair([0, 1, 1], [1, 1, 2], {1: 2}, {1: 1}, [1], "plain") == [2]
    comp, cap = [0, 1, 1, 1, 2], [5, 3, 2, 1, 6]
    for rule in ("guarded", "plain"):
        got = repair(comp, cap, {0: 4, 1: 5, 2: 1}, {0: 1, 1: 2, 2: 1}, [0, 1, 3, 4], rule)
        assert sorted(cap[f] for f in got) == [2, 3, 5, 6]


def test_component_instance_and_infeasible():
    p = problem(F3_EDGES, F3_CUSTOMERS, F3_FACILITIES, 3)
    picks, rows, _, _ = p.grow_and_cover()
    assert len(rows) == 6 and sorted(int(p.fac[f]) for f, _, _ in picks) in ([2, 4, 5], [2, 4, 6])
    with pytest.raises(Infeasible):
        problem(F3_EDGES, F3_CUSTOMERS, F3_FACILITIES, 2).grow_and_cover()


def test_fill_on_a_path():
    net = Network(*zip(*both(F4_EDGES), strict=True))
    p = problem(F4_EDGES, [(1, 0), (2, 3), (3, 5)], [(1, 1, 3), (2, 2, 3), (4, 4, 3)], 3)
    added = fill_to_k(net, p.cust_node, p.fac_node, p.matcher().streams, [0], 3)
    assert [int(p.fac[f]) for f in added] == [4, 2]
    assert sum(r[2] for r in p.assign_to([0, 1, 2])[0]) == 12


def test_directed_distances():
    net = Network([1, 2, 3], [2, 3, 1], [1, 1, 5])
    assert net.distances([0])[2] == 2 and net.distances([2])[0] == 5
    assert net.distances([2], backward=True)[0] == 2
    cut = Network([1, 2], [2, 3], [1, 1])
    assert cut.distances([2])[0] == float("inf")


def test_edge_cases():
    p = problem(F4_EDGES, [(1, 1), (2, 1)], [(1, 1, 2)], 5)
    picks, rows, _, _ = p.grow_and_cover()
    assert [r[2] for r in rows] == [0, 0] and len(picks) == 1
    with pytest.raises(Infeasible):
        problem(F4_EDGES, [(1, 1), (2, 1)], [(1, 1, 1), (2, 2, 0)], 2).grow_and_cover()
    tight = problem(F4_EDGES, [(1, 0), (2, 5)], [(1, 1, 1), (2, 4, 1)], 2)
    assert sum(r[2] for r in tight.grow_and_cover()[1]) == 8


def test_networks_are_held_in_flat_columns():
    """A list of pairs a node took some 200 bytes an arc, more than a task has for 27 million arcs."""
    import tracemalloc

    import numpy as np

    src = np.repeat(np.arange(20_000), 12)
    dst = (src + np.tile([1, 2, 3, 5, 8, 13, -1, -2, -3, -5, -8, -13], 20_000)) % 20_000
    tracemalloc.start()
    net = Network(src * 10, dst * 10, np.full(len(src), 7))
    assert net.backward and tracemalloc.get_traced_memory()[0] < 40 * len(src)
    tracemalloc.stop()
    assert sorted(net.forward[0]) == sorted((v % 20_000, 7) for v in (1, 2, 3, 5, 8, 13, -1, -2, -3, -5, -8, -13))


def test_streams_from_candidates_equal_searches():
    from netfacility.operators.kernel import Stream, streams_from_candidates

    rng = random.Random(3)
    for _ in range(20):
        n = rng.randint(3, 30)
        arcs = [(rng.randrange(n), rng.randrange(n), rng.randint(1, 5)) for _ in range(2 * n)]
        net = Network(*zip(*arcs, strict=True), extra_nodes=range(n))
        cust, fac = [rng.randrange(n) for _ in range(5)], rng.sample(range(n), 3)
        for at, known in streams_from_candidates(net, cust, fac).items():
            one = Stream(net, at, {x: f for f, x in enumerate(fac)})
            assert [known.get(i) for i in range(4)] == [one.get(i) for i in range(4)]


def test_only_the_bounds_asked_for(monkeypatch):
    import numpy as np

    from netfacility.operators import kernel
    from netfacility.operators.solve import run_one

    monkeypatch.setattr(kernel.Problem, "distance_matrix", None)
    part = {kind: [np.array(c) for c in zip(*rows, strict=True)] for kind, rows in (("edge", both(F1_EDGES)), ("cust", F1_CUSTOMERS), ("fac", F1_FACILITIES))}
    assert run_one(part, "bounds", 2, {"only": ("nearest_bound",)}, "one").to_pylist()[0]["a"] == 4


def test_wide_networks_give_the_same(monkeypatch):
    """Searches by waves, components by joined labels and searches begun anew, against those of narrow networks."""
    import numpy as np

    from netfacility.operators import kernel
    from netfacility.operators.kernel import FAR, INF, Again, Stream

    rng = random.Random(11)
    for _ in range(30):
        edges, customers, facilities, k = _random_problem(rng)
        n = 40
        arcs = [(rng.randrange(n), rng.randrange(n), rng.randint(1, 30)) for _ in range(60)]
        net, seen = Network(*zip(*arcs, strict=True), extra_nodes=range(n)), []
        for wide in (10**9, 0):
            monkeypatch.setattr(kernel, "WIDE", wide)
            monkeypatch.setattr(kernel, "MANY", 0)
            near = [INF if d == FAR else d for d in net.distances([3, 7], backward=True)]
            p = problem(edges, customers, facilities, k)
            try:
                runs = [p.grow_and_cover()[:2], p.grow_and_cover(fill_rule="most_attempts")[:2], p.influence()[:2], p.exact()[2]]
            except Infeasible as e:
                runs = str(e)
            seen.append((near, net.between([1, 2, 3], [4, 5, 6, 6]).tolist(), net.between([9], [0, 1], backward=True).tolist(), runs))
        assert seen[0] == seen[1]
        fac_at = {x: f for f, x in enumerate(range(0, n, 3))}
        one, again = Stream(net, 5, fac_at), Again(net, 5, fac_at)
        assert [again.get(i) for i in (0, 4, 1, 13, 14)] == [one.get(i) for i in (0, 4, 1, 13, 14)]
        least = np.arange(n)
        for _ in range(n):
            for a, b, _ in arcs:
                least[[a, b]] = min(least[a], least[b])
        assert net.components().tolist() == least.tolist()


def test_a_network_travels_packed():
    """Each arc was a row with two texts on its way to the task."""
    import pyarrow as pa

    from netfacility.operators.solve import gather, pack

    rows = [("edge", i, 2**40 + i, 7) for i in range(1000)] + [("cust", 1, 2, 0), ("fac", 3, 4, 5)]
    batch = pa.RecordBatch.from_pylist([dict(zip(("rec", "a", "b", "c"), r, strict=True)) for r in rows])
    packed = pa.Table.from_batches(pack([batch.slice(0, 600), batch.slice(600)]))
    assert packed.num_rows == 3
    held = gather(packed.append_column("inst", pa.array(["one"] * 3)).to_batches())["one"]
    assert [("edge", *x) for x in zip(*(c.tolist() for c in held["edge"]), strict=True)] == rows[:1000]
    assert [c.tolist() for c in held["fac"]] == [[3], [4], [5]]
