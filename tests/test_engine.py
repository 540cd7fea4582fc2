"""DataFrame operators against the kernel, SQL and each other, on the smallest tables."""

import duckdb
import pytest
from compare import compare, connect
from fixtures_net import F1_CUSTOMERS, F1_EDGES, F1_FACILITIES, both

import __spark_entry__ as entry
from netfacility.functions.portable import mix, mix_py, mix_sql
from netfacility.operators import baselines, cover, graph, matching, measures
from netfacility.operators.solve import Instance, Run, solve, solve_many
from netfacility.plans import planner, queries, workloads
from netfacility.plans.runtime import cut, explain, fixpoint
from netfacility.schemas import CUSTOMERS, EDGES, FACILITIES
from netfacility.sources import datasource, networks
from netfacility.sources.tables import from_rows, load, read_edges, to_undirected, write, write_result

SF = "/root/testdata/sf0.001"
FAST = [
    "net_plane_nodes", "net_plane_edges", "net_clusters_edges", "net_commerce_edges", "net_stats", "hilbert_keys", "curve_buckets_plan", "nearest_by_rings", "example_optimum", "example_grow_and_cover",
    "gac_uniform", "gac_sparse_repair", "gac_directed", "baseline_curve", "demand_population_quota", "demand_flow_variance", "hourly_demand_sliding", "presence_sessions", "asof_facility_for_order", "interval_open_hours", "cube_weight",
]


@pytest.mark.parametrize("name", FAST)
def test_query_equals_sql(spark, name):
    assert compare(spark, connect(SF), queries.QUERIES[name], queries.SQL[name], SF) == ""


def test_entry_contract(spark):
    assert entry.entry(spark).count() >= 1
    assert set(entry.oracle_sql()) <= set(entry.queries())


def f1(spark, k=2):
    return Instance(from_rows(spark, both(F1_EDGES), EDGES), from_rows(spark, F1_CUSTOMERS, CUSTOMERS), from_rows(spark, F1_FACILITIES, FACILITIES), k)


def test_example_through_spark(spark):
    r = solve(f1(spark))
    assert r.objective().first()["objective"] == 16
    assert {x["fac"] for x in r.selection.collect()} == {12, 16}
    assert measures.check(r.assignment, r.selection, f1(spark).customers, 2).first().asDict() == {"not_once": 0, "customers": 4, "not_open": 0, "over_capacity": 0, "over_k": 0, "picks": 2, "objective": 16}
    assert r.trace.count() == 3


def test_failures_are_reported(spark):
    r = solve_many({"a": Run(f1(spark, 1), options={"raise": False}), "b": Run(f1(spark))})
    assert [x["inst"] for x in r.failed.collect()] == ["a"] and r.objective().count() == 1


def test_labels_equal_searches(spark):
    from netfacility.operators.kernel import Problem

    nodes, edges = workloads.network(spark, SF, "plane", 2.0)
    f = cut(workloads.candidates(nodes, 3, ("supplier",)))
    c = cut(workloads.lowest_customers(nodes, 30))
    pairs, frontier = graph.nearest_candidates(edges, c, f, 4)
    e, cc, ff = ([tuple(r) for r in x.collect()] for x in (edges, c, f))
    p = Problem(*zip(*e, strict=True), *zip(*cc, strict=True), *zip(*ff, strict=True), 3)
    want = set()
    for i in range(30):
        for rank in range(4):
            d, g = p.matcher().streams[i].get(rank)
            want.add((int(p.cust[i]), int(p.fac[g]), d, rank + 1))
    assert {tuple(r) for r in pairs.collect()} == want
    assert frontier.where("next_dist is null").count() == 0
    owner = {r["node"]: r["dist"] for r in graph.cells(edges, f).collect()}
    assert all(owner[n] == min(x[2] for x in want if x[0] == c_) for c_, n in cc)


def test_auction_equals_kernel(spark):
    nodes, edges = workloads.network(spark, SF, "plane", 2.0)
    f, c = cut(workloads.candidates(nodes, 3, ("supplier",))), cut(workloads.lowest_customers(nodes, 14))
    pairs = cut(graph.nearest_candidates(edges, c, f, 10)[0].select("cust", "fac", "dist"))
    from pyspark.sql import functions as F

    demand = cut(c.select("cust", F.lit(1).cast("long").alias("d")))
    match, prices = matching.assign(pairs, demand, f.select("fac", "cap"))
    match, prices = cut(match), cut(prices)
    cost = solve(Instance(edges, c, f, 10), "assign").objective().first()["objective"]
    row = matching.certificate(match, pairs, prices, demand).first()
    assert row["primal"] == cost and row["n"] == 14 and row["gap"] <= 0
    assert matching.unmet(demand, match).isEmpty()
    filled = matching.random_priority_fill(pairs, demand, f.select("fac", "cap"))
    assert filled.count() == 14 and filled.agg(F.sum("dist")).first()[0] >= cost


def test_auction_settles_price_wars(spark):
    """Crowded nodes in components of their own, with room, without, and with several units a customer, against all assignments."""
    import itertools
    import random

    rng = random.Random(11)
    pairs, demand, caps, want, n = [], [], [], 0, 0
    cases = [([1, 1, 1], [1, 1, 1], [[10, 20, 1000]] * 3), ([1, 1, 1], [1, 1], [[5, 900]] * 3)]  # the first fills in 3,923 rounds of single units
    for _ in range(8):
        d, c = [rng.randint(1, 2) for _ in range(3)], [rng.randint(0, 2) for _ in range(4)]
        cases.append((d, c, [[rng.choice([1, 2, 3, 400, 9000]) for _ in c] for _ in d]))
    for d, c, dist in cases:
        choices = [[x for r in range(k + 1) for x in itertools.combinations(range(len(c)), r)] for k in d]
        fits = (t for t in itertools.product(*choices) if all(sum(j in x for x in t) <= c[j] for j in range(len(c))))
        units, cost = min((-sum(map(len, t)), sum(dist[i][j] for i, x in enumerate(t) for j in x)) for t in fits)
        want, n = want + cost, n - units
        first, fac = len(demand), 1000 + len(caps)
        pairs += [(first + i, fac + j, dist[i][j]) for i in range(len(d)) for j in range(len(c))]
        demand += [(first + i, k) for i, k in enumerate(d)]
        caps += [(fac + j, k) for j, k in enumerate(c)]
    pairs, demand, caps = (spark.createDataFrame(*x) for x in ((pairs, "cust long, fac long, dist long"), (demand, "cust long, d long"), (caps, "fac long, cap long")))
    got = matching.assign(pairs, demand, caps, patience=4)[0].collect()
    assert (len(got), sum(r["dist"] for r in got)) == (n, want)
    with pytest.raises(RuntimeError):
        matching.assign(pairs, demand, caps, max_rounds=1)


def test_distributed_assignment_sees_far_candidates(spark):
    """70 candidates, of which the customers of one node first see two: the third and fourth customer need what lies beyond."""
    from pyspark.sql import functions as F

    from netfacility.operators.distributed import least_match

    edges = from_rows(spark, both([(0, 1, 1)] + [(1, 100 + j, 3 + 5 * j) for j in range(70)]), EDGES)
    c, f = from_rows(spark, [(1, 0), (2, 0), (3, 0), (4, 101)], CUSTOMERS), from_rows(spark, [(j, 100 + j, 1) for j in range(70)], FACILITIES)
    near, unseen = (cut(x) for x in graph.nearest_candidates(edges, c, f, 2))
    demand = cut(c.select("cust", F.lit(1).cast("long").alias("d")))
    match, pairs, _, upto = least_match(edges, c, f, demand, near, unseen, 2)
    got = match.agg(F.count("cust"), F.sum("dist")).first()
    assert tuple(got) == (4, solve(Instance(edges, c, f, 70), "assign").objective().first()["objective"]) and upto > 2


@pytest.mark.parametrize("per_component", [True, False])
def test_curve_buckets_on_one_node_all_open(spark, per_component):
    """140 buckets of one centre: the 65th and later ones find the next nearest candidates."""
    edges = from_rows(spark, both([(0, 1 + j, 1) for j in range(150)]), EDGES)
    nodes = spark.createDataFrame([(0, 0, 0), *[(1 + j, 10 * (j + 1), 0) for j in range(150)]], "node long, x long, y long")
    c, f = from_rows(spark, [(i, 0) for i in range(280)], CUSTOMERS), from_rows(spark, [(j, 1 + j, 2) for j in range(150)], FACILITIES)
    got = [r["fac"] for r in baselines.curve_picks(Instance(edges, c, f, 140), nodes, per_component=per_component).collect()]
    assert sorted(got) == list(range(140))


def test_cover_rounds_equal_lazy(spark):
    import random

    from netfacility.operators.kernel import greedy_cover

    rng = random.Random(4)
    match = [(c, f) for c in range(40) for f in rng.sample(range(9), 3)]
    df = spark.createDataFrame(match, "cust long, fac long")
    sets = [{c for c, f in match if f == g} for g in range(9)]
    used = {0: 2, 3: 1}
    got = [(r["fac"], r["gain"]) for r in cover.greedy_cover(df, 4, spark.createDataFrame(list(used.items()), "fac long, iter int"))[0].orderBy("pick_no").collect()]
    assert got == greedy_cover(sets, 4, used)[0]


def test_lazy_cover_runs_in_a_task(spark, monkeypatch):
    """Only the picks reach the driver, not the match of all customers."""
    import random

    from pyspark.sql.classic.dataframe import DataFrame

    from netfacility.operators.kernel import greedy_cover

    rng, seen = random.Random(5), []
    rows = [(c, f) for c in range(60) for f in rng.sample(range(10, 20), 3)]
    monkeypatch.setattr(queries, "supplier_match", lambda *a: spark.createDataFrame(rows, "cust long, fac long"))
    collect = DataFrame.collect
    monkeypatch.setattr(DataFrame, "collect", lambda self: seen.append(collect(self)) or seen[-1])
    assert queries.QUERIES["cover_dominant_equals_lazy"](spark, SF).first()["equal"]
    assert max(map(len, seen)) <= 6
    monkeypatch.undo()
    got = [(r["fac"] - 10, r["gain"]) for r in queries.lazy_cover(spark.createDataFrame(rows, "cust long, fac long"), 6).orderBy("pick_no").collect()]
    assert got == greedy_cover([{c for c, f in rows if f == g} for g in range(10, 20)], 6, {})[0]


def test_components_and_core(spark):
    edges = from_rows(spark, both([(1, 2, 1), (2, 3, 1), (7, 8, 1)]), EDGES)
    nodes = spark.createDataFrame([(i,) for i in (1, 2, 3, 7, 8, 9)], "node long")
    assert {tuple(r) for r in graph.components(edges, nodes).collect()} == {(1, 1), (2, 1), (3, 1), (7, 7), (8, 7), (9, 9)}
    kept, arcs = graph.core(nodes, edges)
    assert {r[0] for r in kept.collect()} == {1, 2, 3} and arcs.count() == 4
    assert graph.components(networks.page_links(spark, SF)).count() > 5


def test_quota_adds_up(spark):
    c = spark.createDataFrame([(i, 1 if i < 7 else 2) for i in range(10)], "cust long, comp long")
    f = spark.createDataFrame([(i, 1 + i % 2, 4) for i in range(12)], "fac long, comp long, cap long")
    got = {r["comp"]: r["share"] for r in baselines.quota(c, f, 5).collect()}
    assert sum(got.values()) == 5 and got[1] > got[2] >= 1


def test_sources_round_trip(spark, tmp_path):
    edges = from_rows(spark, F1_EDGES, EDGES)
    for fmt in ("parquet", "json", "orc", "csv"):
        write(edges, str(tmp_path / fmt), fmt)
        assert read_edges(spark, str(tmp_path / fmt), fmt).count() == 10
    (tmp_path / "net.txt").write_text("1 2 5\n2 1 3\n1 2 4\n3 3 1\n")
    assert {tuple(r) for r in read_edges(spark, str(tmp_path / "net.txt"), "text").collect()} == {(1, 2, 4), (2, 1, 3)}
    assert to_undirected(edges).count() == 20
    (tmp_path / "bad.txt").write_text("1 2 0\n")
    with pytest.raises(ValueError):
        read_edges(spark, str(tmp_path / "bad.txt"), "text")
    write_result(solve(f1(spark)), str(tmp_path / "result"))
    assert spark.read.parquet(str(tmp_path / "result/assignment")).count() == 4


def test_data_source_and_sql_surface(spark):
    from netfacility.functions import udtfs

    datasource.register(spark)
    df = spark.read.format("plane_net").option("n", 500).option("parts", 3).load()
    assert df.count() == 500 and df.where("node = 7").first()["x"] == mix_py(7, 1) % 1_000_000
    udtfs.register(spark)
    assert spark.sql("SELECT * FROM k_subsets(4, 2)").count() == 6
    assert spark.sql("SELECT * FROM radius_cells(25, 35, 10)").count() == 9
    assert spark.sql("SELECT mix_key(12, 3), grid_cell(25, 10)").first()[:] == (mix_py(12, 3), 2)
    assert duckdb.sql(f"SELECT {mix_sql('12', 3)}").fetchall()[0][0] == mix_py(12, 3)
    assert df.where("node = 12").select(mix(df["node"], 3)).first()[0] == mix_py(12, 3)


def test_planner_and_runtime(spark):
    plan = planner.plan(f1(spark))
    assert plan.tier == "kernel" and "4 customers" in str(plan)
    assert planner.solve_planned(f1(spark)).objective().first()["objective"] == 16
    edges = from_rows(spark, both(F1_EDGES), EDGES)
    front = spark.createDataFrame([(1, 0)], "node long, dist long")
    assert planner.salt_hubs(front, edges, 4, 1).count() == 3
    assert planner.partial_topk(edges, "src", ["w", "dst"], 1).count() == 10
    state, rounds = fixpoint(lambda s: s.selectExpr("least(x + 1, 3) x"), spark.createDataFrame([(0,)], "x int"), lambda a, b: a.first() != b.first())
    assert state.first()[0] == 3 and rounds == 4
    scan = explain(load(spark, SF, "lineitem", ["l_partkey"]).where("l_partkey > 5"))
    assert "PushedFilters: [IsNotNull(l_partkey), GreaterThan(l_partkey,5)]" in scan and "ReadSchema: struct<l_partkey:bigint>" in scan


def test_metamorphic(spark):
    nodes, edges = workloads.network(spark, SF, "plane", 2.0)
    c, f = cut(workloads.lowest_customers(nodes, 20)), cut(workloads.candidates(nodes, 6, ("supplier",)))
    base = solve(Instance(edges, c, f, 10), "assign").objective().first()["objective"]
    scaled = solve(Instance(edges.selectExpr("src", "dst", "w * 3 w"), c, f, 10), "assign").objective().first()["objective"]
    roomier = solve(Instance(edges, c, f.selectExpr("fac", "node", "cap + 5 cap"), 10), "assign").objective().first()["objective"]
    assert scaled == 3 * base and roomier <= base


def test_sampling_generators(spark):
    nodes, edges = workloads.network(spark, SF, "plane", 2.0)
    venues = workloads.part_candidates(spark, SF, nodes, hours=True)
    assert workloads.voronoi_customers(edges, nodes, venues, workloads.occupancy(spark, SF), 40).distinct().count() == 40
    assert workloads.population_customers(spark, SF, nodes, 50).count() == 50
    assert 0 < workloads.flow_customers(spark, SF, nodes, 10).count() <= 10
    per_hour = workloads.flow_divergence(spark, SF).groupBy("hour").sum("divergence").collect()
    assert all(r[1] == 0 for r in per_hour)


def test_quality_table(spark):
    rows = {r["method"]: r for r in workloads.quality_table(spark, SF, "W1").collect()}
    assert set(rows) == {"grow_and_cover", "greedy_fill", "curve_buckets", "influence"}
    assert rows["grow_and_cover"]["final_gap"] == 0 and all(r["failed"] or r["assigned"] == rows["grow_and_cover"]["assigned"] for r in rows.values())


def test_workloads_hold_all_methods_and_points(spark, monkeypatch):
    solved = []
    monkeypatch.setattr("netfacility.operators.solve.solve_many", lambda runs: solved.extend(runs) or solve_many({"a": Run(f1(spark))}))
    rows = workloads.quality_table(spark, SF, "W16").collect()
    assert {r["parameter"] for r in rows} == {f"m={m}" for m in (128, 256, 512, 1024, 2048)}
    assert solved and all((r["failed"] is None) == (f"W16:{r['parameter']}|{r['method']}" in solved) for r in rows)
    methods = {x.split("|")[1] for x in workloads.workload(spark, SF, "W19")}
    assert methods == {"grow_and_cover", "greedy_fill", "curve_buckets", "exact", "influence", "average_first"}
    assert {x.split("|")[1] for x in workloads.workload(spark, SF, "W2")} == {"grow_and_cover", "greedy_fill", "curve_buckets", "exact"}
    every = workloads.workload(spark, SF, "W11")
    nodes = workloads.network(spark, SF, "clusters25", 2.0, 0.5, True)[0]
    whole = workloads.order_customers(spark, SF).join(nodes.select("node"), "node").count()
    assert max(r.instance.customers.count() for r in every.values()) == whole


def test_customers_that_nothing_reaches_are_farthest(spark, monkeypatch):
    nodes = spark.createDataFrame([(1, "customer"), (11, "customer"), (21, "customer"), (2, "supplier")], "node long, kind string")
    edges = from_rows(spark, both([(1, 2, 5), (2, 21, 7)]), EDGES)
    monkeypatch.setattr(workloads, "network", lambda *a: (nodes, edges))
    got = [tuple(r) for r in queries.QUERIES["top_customers_by_distance"](spark, SF).collect()]
    assert got == [(11, 10**11), (21, 7), (1, 5)]


@pytest.mark.parametrize("name, table", [("example_optimum", "lineitem"), ("example_branch_and_bound", "lineitem"), ("example_influence", "lineitem"), ("fill_to_k_sequence", "customer"), ("recursive_widths", "orders"), *[(f"example_{x}", "lineitem") for x in ("average_first", "grow_all", "grow_and_cover", "rounds")], ("repair_sequence", "supplier")])
def test_examples_read_given_tables(spark, monkeypatch, name, table):
    from netfacility.plans import report_queries

    read = []
    for module in (queries, report_queries):
        monkeypatch.setattr(module, "load", lambda s, d, t, *a: read.append(t) or load(s, d, t, *a))
    assert compare(spark, connect(SF), queries.QUERIES[name], queries.SQL[name], SF) == "" and table in read


def test_example_greedy_fill_reads_order_lines(spark, monkeypatch):
    read = []
    monkeypatch.setattr(queries, "load", lambda s, d, t, *a: read.append(t) or load(s, d, t, *a))
    got, low = queries.QUERIES["example_greedy_fill"](spark, SF).first(), connect(SF).sql(queries.SQL["example_optimum"]).fetchall()[0][0]
    assert got["objective"] >= low and "lineitem" in read


def test_joins_run_over_whole_tables(spark):
    for name, sql in {
        "interval_open_hours_whole": "SELECT l_orderkey, l_linenumber, p_partkey FROM lineitem JOIN part ON l_quantity BETWEEN p_size AND p_size + 3",
        "asof_facility_for_order_whole": "SELECT o_orderkey, (SELECT arg_max(event_id, (ts, event_id)) FROM events WHERE user_id = o_custkey AND ts <= TIMESTAMP '2024-01-15 00:00:00' + INTERVAL (o_orderkey % 10) DAY) AS event_id FROM orders WHERE o_custkey IN (SELECT user_id FROM events)",
    }.items():
        assert compare(spark, connect(SF), queries.QUERIES[name], sql, SF) == ""


@pytest.mark.parametrize("name", ["gac_multi_customer_whole", "gac_variants_whole", "baseline_curve_whole", "lower_bounds_whole"])
def test_methods_run_over_whole_tables(spark, name):
    assert queries.QUERIES[name](spark, SF).count() >= 1
