"""Queries do their whole job, and the kernel does it without walking over what it has."""

import random

import pytest

SMALL = "/root/testdata/sf0.001"


class _Seen(Exception):
    pass


def test_round_statistics_grows_to_the_end(spark, monkeypatch):
    """Growth ended after 400,000 places, and the rounds that were left were missing."""
    from netfacility.plans import queries

    def seen(runs):
        raise _Seen(runs)

    monkeypatch.setattr(queries, "solve_many", seen)
    with pytest.raises(_Seen) as found:
        queries.round_statistics(spark, SMALL)
    (run,) = found.value.args[0].values()
    assert run.method == "grow_and_cover" and run.options.get("max_work") is None and run.options.get("max_rounds") is None


def test_few_customers_keep_their_cover_and_pass_over_no_held_pair(monkeypatch):
    """Every round put all asked candidates on a heap again, and every search walked over all pairs its customers hold."""
    from fixtures_net import problem

    from netfacility.operators import kernel

    rng, cover = random.Random(6), kernel.greedy_cover
    calls, found = [0], []
    monkeypatch.setattr(kernel, "greedy_cover", lambda *a: (calls.__setitem__(0, calls[0] + 1), cover(*a))[1])
    for t in range(60):
        n = rng.randint(5, 40)
        edges = [(i, rng.randrange(i), rng.randint(1, 4)) for i in range(1, n)] + [(*rng.sample(range(n), 2), rng.randint(1, 4)) for _ in range(n)]
        customers = [(i, rng.randrange(n)) for i in range(rng.randint(1, 70 if t % 9 == 0 else 9))]
        facilities = [(f, v, rng.randint(0, 4)) for f, v in enumerate(rng.sample(range(n), rng.randint(2, min(20, n))))]
        k, both = rng.randint(1, len(facilities)), []
        for words in (0, 8):
            monkeypatch.setattr(kernel, "WORDS", words)
            calls[0] = 0
            for method in ("grow_and_cover", "average_first"):
                try:
                    picks, rows, trace, facts = getattr(problem(edges, customers, facilities, k), method)(tie="recency" if t % 2 else "arbitrary")
                    both.append((picks, rows, [x[:7] for x in trace], facts))
                except kernel.Infeasible:
                    both.append(None)
        assert both[:2] == both[2:] and calls[0] == 0
        found += both
    assert sum(x is not None for x in found) > 100
    m = problem([(i, i + 1, 1) for i in range(300)], [(0, 0)], [(f, f, 1) for f in range(301)], 1).matcher()
    for held in range(300):
        assert m.match_one(0) and len(m.held[0]) == held + 1 and not m.spare[0]


def test_lagrange_bound_searches_once(monkeypatch):
    """The random picks of its target searched the network again, whose distances were all known."""
    from fixtures_net import problem

    from netfacility.operators import kernel

    edges, customers = [(i, i // 3, 1 + i % 5) for i in range(1, 400)], [(c, c * 9) for c in range(40)]
    p = problem(edges, customers, [(f, f * 2, 5) for f in range(150)], 12)
    assert p.random(dist=p.distance_matrix()) == p.random()
    low, searched = p.lagrange_bound(), []
    monkeypatch.setattr(kernel.Network, "distances", lambda self, sources, *a, f=kernel.Network.distances, **b: (searched.append(sources), f(self, sources, *a, **b))[1])
    monkeypatch.setattr(kernel, "Stream", None)
    assert p.lagrange_bound() == low and len(searched) == len(customers)


def test_lagrange_query_solves_both_at_once(spark, monkeypatch):
    from netfacility.plans import queries

    def seen(runs):
        raise _Seen(runs)

    monkeypatch.setattr(queries, "solve", None)
    monkeypatch.setattr(queries, "solve_many", seen)
    with pytest.raises(_Seen) as found:
        queries.lower_bound_lagrange(spark, SMALL)
    assert sorted(r.method for r in found.value.args[0].values()) == ["bounds", "grow_and_cover"]


def test_many_customers_search_side_by_side(monkeypatch):
    """Every customer's search of a wide network went place by place, and began anew for its second candidate."""
    from fixtures_net import problem

    from netfacility.operators import kernel

    rng, search = random.Random(9), kernel.Stream
    for name, value in (("WIDE", 0), ("MANY", 0), ("SIDE_BY_SIDE", 0), ("AHEAD", 700)):
        monkeypatch.setattr(kernel, name, value)
    monkeypatch.setattr(kernel, "few_candidates", lambda *_: False)
    for t in range(30):
        n = rng.choice((40, 200, 900))
        edges = [(i, rng.randrange(max(0, i - 9), i), rng.randint(1, 4)) for i in range(1, n) if i % 50 or t % 3] + [(*rng.sample(range(n), 2), rng.randint(1, 9)) for _ in range(n // 4)]
        p = problem(edges, [(i, rng.randrange(n)) for i in range(30)], [(f, v, 9) for f, v in enumerate(rng.sample(range(n), n // 3))], 5, directed=t % 2 == 0)
        fac_at = {v: f for f, v in enumerate(p.fac_node)}
        for stream, node in zip(kernel.streams_of(p.net, p.cust_node, fac_at, {}), p.cust_node, strict=True):
            one, had = search(p.net, node, fac_at), len(stream.found)
            assert had >= kernel.FIRST or one.get(had) is None and stream.ended
            assert [stream.get(i) for i in range(40)] == [one.get(i) for i in range(40)]
    q = problem([(i, i + 1, 1) for i in range(800)], [(c, c * 10) for c in range(80)], [(f, f * 8, 4) for f in range(100)], 40)
    monkeypatch.setattr(kernel.Stream, "get", None)
    assert len(q.assign_to(list(range(100)))[0]) == 80


def test_centres_take_the_nearest_unused_candidate():
    """Every centre met every candidate of its component: 2,160 times 216,000 rows, each ranked."""
    import numpy as np

    from netfacility.operators.baselines import nearest_unused

    rng = np.random.default_rng(3)
    for side in (3, 40, 10_000):
        for n, k in ((1, 1), (30, 40), (500, 60), (2_000, 300)):
            x, y, cx, cy = (rng.integers(-side, side, size) for size in (n, n, k, k))
            fac, used, want = rng.permutation(n * 3)[:n], set(), []
            for a, b in zip(cx, cy, strict=True):
                left = [((p - a) ** 2 + (q - b) ** 2, f) for p, q, f in zip(x, y, fac, strict=True) if f not in used]
                if left:
                    want.append(int(min(left)[1]))
                    used.add(min(left)[1])
            assert nearest_unused(cx, cy, x, y, fac) == want
    n, k = 200_000, 2_000
    assert len(set(nearest_unused(*(rng.integers(0, 1_000_000, size) for size in (k, k, n, n)), np.arange(n)))) == k
