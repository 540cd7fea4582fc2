"""Queries over the given tables, one per method, variant, baseline, measure, workload or operator; and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netfacility.functions.portable import mix, mix_sql
from netfacility.functions.spatial import centroid, hilbert_key, hilbert_sql, nearest_targets
from netfacility.operators import baselines, cover, graph, matching, measures
from netfacility.operators.relational import asof, interval_join
from netfacility.operators.solve import Instance, Run, solve, solve_many
from netfacility.plans import workloads as wl
from netfacility.plans.runtime import cut
from netfacility.schemas import CUSTOMERS, EDGES, FACILITIES
from netfacility.sources import networks as nw
from netfacility.sources.tables import from_rows, load
from netfacility.streaming import flows

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return add


# ---------------------------------------------------------------- networks
def plane_edges_sql(alpha: float) -> tuple[str, str]:
    return nw.radius_sql("SELECT * FROM plane", "(SELECT r FROM radius)"), f"plane AS ({nw.PLANE_NODES_SQL}), radius AS (SELECT CAST(floor(CAST({alpha} AS DOUBLE)*{nw.SIDE}/sqrt(CAST(count(*) AS DOUBLE))) AS BIGINT) AS r FROM plane)"


def with_plane(alpha: float, body: str, recursive: bool = False) -> str:
    edges, ctes = plane_edges_sql(alpha)
    return f"WITH {'RECURSIVE ' if recursive else ''}{ctes}, edges AS MATERIALIZED ({edges}){body}"


def with_clusters(body: str, alpha: float = 2.0, sigma: float = 1.0, recursive: bool = False) -> str:
    nodes = nw.cluster_nodes_sql(25, sigma)
    near = nw.radius_sql("SELECT * FROM nodes", "(SELECT r FROM radius)")
    hub = "SELECT a.node AS src, b.node AS dst, greatest(CAST(1 AS BIGINT), CAST(floor(sqrt(CAST((a.x-b.x)*(a.x-b.x)+(a.y-b.y)*(a.y-b.y) AS DOUBLE))) AS BIGINT)) AS w FROM nodes a JOIN nodes b ON a.node <> b.node WHERE a.kind = 'hub' AND b.kind = 'hub'"
    return f"WITH {'RECURSIVE ' if recursive else ''}nodes AS MATERIALIZED ({nodes}), radius AS (SELECT CAST(floor(CAST({alpha} AS DOUBLE)*{nw.SIDE}/sqrt(CAST(count(*) AS DOUBLE))) AS BIGINT) AS r FROM nodes), edges AS MATERIALIZED (SELECT src, dst, min(w) AS w FROM (({near}) UNION ALL ({hub})) GROUP BY src, dst){body}"


@query(f"SELECT * FROM ({nw.PLANE_NODES_SQL})")
def net_plane_nodes(spark, sf_dir):
    return nw.plane_nodes(spark, sf_dir)


@query(with_plane(2.0, " SELECT * FROM edges"))
def net_plane_edges(spark, sf_dir):
    return nw.plane_edges(spark, sf_dir, 2.0)


@query(f"SELECT * FROM ({nw.cluster_nodes_sql(25)})")
def net_clusters_nodes(spark, sf_dir):
    return nw.cluster_nodes(spark, sf_dir)


@query(f"SELECT * FROM ({nw.cluster_nodes_sql(5, 0.5)})")
def net_regions_nodes(spark, sf_dir):
    return nw.cluster_nodes(spark, sf_dir, 5, 0.5)


@query(with_clusters(" SELECT * FROM edges"))
def net_clusters_edges(spark, sf_dir):
    return nw.cluster_edges(spark, sf_dir)


@query(nw.COMMERCE_SQL)
def net_commerce_edges(spark, sf_dir):
    return nw.commerce_edges(spark, sf_dir)


@query(nw.VECTORS_SQL)
def net_vector_arcs(spark, sf_dir):
    return nw.knn_arcs(load(spark, sf_dir, "embeddings"))


@query(measures.NETWORK_STATS_SQL.format(edges=nw.COMMERCE_SQL))
def net_stats(spark, sf_dir):
    return measures.network_stats(nw.commerce_edges(spark, sf_dir))


@query(f"WITH e AS ({nw.COMMERCE_SQL}), d AS (SELECT src, count(*) AS degree FROM e GROUP BY src) SELECT degree, count(*) AS nodes FROM d GROUP BY degree")
def net_degree_hist(spark, sf_dir):
    return graph.degree(nw.commerce_edges(spark, sf_dir)).groupBy("degree").agg(F.count(F.lit(1)).alias("nodes"))


@query(
    f"WITH e AS ({nw.COMMERCE_SQL}), d AS (SELECT src, count(*) AS degree FROM e GROUP BY src), "
    "c AS (SELECT r_name AS region, n_name AS nation, degree FROM d JOIN customer ON src = c_custkey*10+1 JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey) "
    "SELECT region, nation, CAST(sum(degree) AS BIGINT) AS arcs, max(degree) AS top FROM c GROUP BY ROLLUP (region, nation)"
)
def net_degree_rollup(spark, sf_dir):
    d = graph.degree(nw.commerce_edges(spark, sf_dir))
    c = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]).select((F.col("c_custkey") * 10 + 1).alias("node"), "c_nationkey")
    place = load(spark, sf_dir, "nation").join(load(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", F.col("n_name").alias("nation"), F.col("r_name").alias("region"))
    return d.join(c, "node").join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey")).rollup("region", "nation").agg(F.sum("degree").alias("arcs"), F.max("degree").alias("top"))


# ---------------------------------------------------------------- graph operators
KEYED = ", reach(node, comp) USING KEY (node) AS (SELECT node, node AS comp FROM plane UNION SELECT e.dst, min(r.comp) FROM reach r JOIN edges e ON e.src = r.node JOIN recurring.reach k ON k.node = e.dst WHERE r.comp < k.comp GROUP BY e.dst), comps AS (SELECT node, comp FROM reach)"


@query(with_plane(1.2, KEYED + " SELECT node, comp FROM comps", True))
def components_sparse(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 1.2)
    return graph.components(edges, nodes)


@query(
    with_plane(
        1.2,
        KEYED + f", cust AS (SELECT node FROM plane WHERE kind = 'customer' ORDER BY {mix_sql('node', 7)}, node LIMIT 200), "
        f"need AS (SELECT comp, count(*) AS n_cust FROM cust JOIN comps USING (node) GROUP BY comp), fac AS (SELECT comp, 1 + {mix_sql('node', 9)} % 10 AS cap, node AS fac FROM plane JOIN comps USING (node)), "
        "run AS (SELECT comp, cap, sum(cap) OVER w AS run, row_number() OVER w AS r FROM fac WINDOW w AS (PARTITION BY comp ORDER BY cap DESC, fac ROWS UNBOUNDED PRECEDING)) "
        "SELECT comp, n_cust, CAST(sum(cap) AS BIGINT) AS cap_sum, CAST(min(CASE WHEN run >= n_cust THEN r END) AS BIGINT) AS kg FROM need JOIN run USING (comp) GROUP BY comp, n_cust",
        True,
    )
)
def feasible_by_component(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 1.2)
    comp = cut(graph.components(edges, nodes))
    c = wl.uniform_customers(nodes, 200).join(comp, "node").select("cust", "comp")
    f = wl.candidates(nodes, None).join(comp, "node").select("fac", "comp", "cap")
    return measures.feasible_by_component(c, f).select("comp", "n_cust", "cap_sum", F.col("kg").cast("long").alias("kg"))


PATHS = """, paths(node, dist) USING KEY (node) AS (SELECT node, CAST({start} AS BIGINT) AS dist FROM nodes UNION
  SELECT e.dst, min(p.dist + e.w) FROM paths p JOIN edges e ON e.src = p.node JOIN recurring.paths k ON k.node = e.dst
  WHERE p.dist < 1000000000000 AND p.dist + e.w < k.dist GROUP BY e.dst)"""


@query(with_clusters(PATHS.format(start="CASE WHEN node = 4 THEN 0 ELSE 1000000000000 END") + " SELECT node, dist FROM paths WHERE dist < 1000000000000", recursive=True))
def sssp_hub(spark, sf_dir):
    _, edges = wl.network(spark, sf_dir, "clusters25")
    return graph.shortest_paths(edges, spark.createDataFrame([(4, 4)], "node long, owner long")).select("node", "dist")


OWNED = """, lab(node, d) USING KEY (node) AS (SELECT node, CASE WHEN kind = 'supplier' THEN node ELSE 1000000000000000000 END AS d FROM plane UNION
  SELECT e.dst, min(p.d + e.w * 10000000) FROM lab p JOIN edges e ON e.src = p.node JOIN recurring.lab k ON k.node = e.dst
  WHERE p.d < 1000000000000000000 AND p.d + e.w * 10000000 < k.d GROUP BY e.dst)"""


@query(with_plane(2.0, OWNED + " SELECT node, CAST(d % 10000000 AS BIGINT) AS owner, CAST(d // 10000000 AS BIGINT) AS dist FROM lab WHERE d < 1000000000000000000", True))
def multi_source_owner(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    return graph.cells(edges, wl.candidates(nodes, 20, ("supplier",)))


FROM_SOURCES = """, src AS (SELECT node AS fac FROM plane WHERE kind = 'supplier'),
far(node, fac, dist) USING KEY (node, fac) AS (SELECT fac, fac, CAST(0 AS BIGINT) FROM src UNION
  SELECT e.dst, p.fac, min(p.dist + e.w) FROM far p JOIN edges e ON e.src = p.node LEFT JOIN recurring.far k ON k.node = e.dst AND k.fac = p.fac
  WHERE k.dist IS NULL OR p.dist + e.w < k.dist GROUP BY e.dst, p.fac),
near AS (SELECT node, fac, dist, row_number() OVER (PARTITION BY node ORDER BY dist, fac) AS nn_rank FROM far)"""


@query(with_plane(2.0, FROM_SOURCES + " SELECT node AS cust, fac, dist, CAST(nn_rank AS INTEGER) AS nn_rank FROM near JOIN plane USING (node) WHERE kind = 'customer' AND nn_rank <= 5", True))
def nearest5_suppliers(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    c = nodes.where("kind = 'customer'").select(F.col("node").alias("cust"), "node")
    return graph.nearest_candidates(edges, c, wl.candidates(nodes, 20, ("supplier",)), 5)[0]


def supplier_match(spark, sf_dir) -> DataFrame:
    return cut(nearest5_suppliers(spark, sf_dir).where("nn_rank <= 3").select("cust", "fac"), "match")


@query(
    with_plane(
        2.0,
        FROM_SOURCES
        + """, m AS MATERIALIZED (SELECT node AS cust, fac FROM near JOIN plane USING (node) WHERE kind = 'customer' AND nn_rank <= 3),
    pick(no, fac, gain, done) AS (SELECT 0, CAST(0 AS BIGINT), CAST(0 AS BIGINT), CAST([] AS BIGINT[])
      UNION ALL SELECT no + 1, b.fac, b.gain, list_append(done, b.fac) FROM pick, LATERAL (
        SELECT fac, count(*) AS gain FROM m WHERE cust NOT IN (SELECT cust FROM m WHERE list_contains(pick.done, fac)) GROUP BY fac ORDER BY gain DESC, fac LIMIT 1) b WHERE no < 6)
    SELECT CAST(no AS INTEGER) AS pick_no, fac, gain FROM pick WHERE no > 0""",
        True,
    )
)
def cover_greedy_once(spark, sf_dir):
    picks, _ = cover.greedy_cover(supplier_match(spark, sf_dir), 6)
    return picks.select("pick_no", "fac", "gain")


@query("SELECT true AS equal")
def cover_dominant_equals_lazy(spark, sf_dir):
    match = supplier_match(spark, sf_dir)
    mine, lazy = ([(r["fac"], r["gain"]) for r in picks.orderBy("pick_no").collect()] for picks in (cover.greedy_cover(match, 6)[0], lazy_cover(match, 6)))  # six rows each
    return spark.createDataFrame([(mine == lazy,)], "equal boolean")


def lazy_cover(match: DataFrame, k: int) -> DataFrame:
    """pick_no, fac, gain of the kernel's cover over match (cust, fac), in one task."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        from netfacility.operators.kernel import greedy_cover

        held = [(b["fac"].to_numpy(), b["cust"].to_numpy()) for b in batches]
        if held:
            fac, cust = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.argsort(fac, kind="stable")
            ids, first = np.unique(fac[order], return_index=True)
            picks, _ = greedy_cover([set(c.tolist()) for c in np.split(cust[order], first[1:])], k, {})
            yield pa.RecordBatch.from_pydict({"pick_no": pa.array(range(1, len(picks) + 1), pa.int64()), "fac": pa.array([int(ids[f]) for f, _ in picks], pa.int64()), "gain": pa.array([g for _, g in picks], pa.int64())})

    return match.select("cust", "fac").repartition(1).mapInArrow(run, "pick_no long, fac long, gain long")


# ---------------------------------------------------------------- plane geometry and the curve baseline
@query(f"SELECT node, CAST({hilbert_sql('x', 'y', 10, nw.SIDE)} AS BIGINT) AS hkey FROM ({nw.PLANE_NODES_SQL}) WHERE kind = 'customer'")
def hilbert_keys(spark, sf_dir):
    n = nw.plane_nodes(spark, sf_dir).where("kind = 'customer'")
    return n.select("node", hilbert_key(F.col("x"), F.col("y"), 10, nw.SIDE).alias("hkey"))


CURVE = f"WITH n AS (SELECT node AS cust, x, y, CAST({hilbert_sql('x', 'y', 10, nw.SIDE)} AS BIGINT) AS hkey FROM ({nw.PLANE_NODES_SQL}) WHERE kind = 'customer'), b AS (SELECT cust, x, y, hkey, CAST((row_number() OVER (ORDER BY hkey, cust) - 1) // ((SELECT count(*) FROM n) // 10 + CASE WHEN (SELECT count(*) FROM n) % 10 > 0 THEN 1 ELSE 0 END) AS BIGINT) AS bucket FROM n)"


@query(CURVE + " SELECT cust, x, y, hkey, bucket FROM b")
def curve_buckets_plan(spark, sf_dir):
    n = nw.plane_nodes(spark, sf_dir)
    return baselines.curve_plan(n.where("kind = 'customer'").select(F.col("node").alias("cust"), "node"), n, 10)


@query(CURVE + " SELECT bucket, CAST(floor(sum(x)/CAST(count(*) AS DOUBLE)) AS BIGINT) AS x, CAST(floor(sum(y)/CAST(count(*) AS DOUBLE)) AS BIGINT) AS y, count(*) AS n FROM b GROUP BY bucket")
def curve_centroids(spark, sf_dir):
    return centroid(curve_buckets_plan(spark, sf_dir), "bucket")


@query(
    f"WITH n AS ({nw.PLANE_NODES_SQL}), d AS (SELECT c.node AS id, s.node AS target, (c.x-s.x)*(c.x-s.x)+(c.y-s.y)*(c.y-s.y) AS d2 FROM n c JOIN n s ON c.kind = 'customer' AND s.kind = 'supplier'), "
    "r AS (SELECT *, row_number() OVER (PARTITION BY id ORDER BY d2, target) AS r FROM d) SELECT id, target, CAST(d2 AS BIGINT) AS d2 FROM r WHERE r = 1"
)
def nearest_by_rings(spark, sf_dir):
    n = nw.plane_nodes(spark, sf_dir)
    s = n.where("kind = 'supplier'").select(F.col("node").alias("target"), F.col("x").alias("tx"), F.col("y").alias("ty"))
    return nearest_targets(n.where("kind = 'customer'").select(F.col("node").alias("id"), "x", "y"), s, nw.SIDE, s.count())


# ---------------------------------------------------------------- the worked example
EXAMPLE = [(1, 14, 1), (1, 12, 4), (1, 15, 9), (2, 15, 1), (2, 16, 2), (3, 11, 1), (3, 12, 4), (4, 13, 1), (4, 12, 5), (4, 16, 6)]
EXAMPLE_SQL = f"""WITH RECURSIVE e1(a, b, w) AS (VALUES {', '.join(map(str, EXAMPLE))}),
e AS (SELECT CAST(a AS BIGINT) AS src, CAST(b AS BIGINT) AS dst, CAST(w AS BIGINT) AS w FROM e1 UNION ALL SELECT b, a, w FROM e1),
p AS (SELECT CAST(i AS BIGINT) AS cust, CAST(i AS BIGINT) AS node, CAST(0 AS BIGINT) AS dist, 0 AS hops FROM range(1, 5) t(i)
  UNION ALL SELECT cust, dst, dist + w, hops + 1 FROM p JOIN e ON src = node WHERE hops < 9 AND dist < 40),
d AS (SELECT cust, node AS fac, min(dist) AS dist FROM p WHERE node > 10 GROUP BY cust, node),
sel AS (SELECT a.f AS f1, b.f AS f2 FROM range(11, 17) a(f) JOIN range(11, 17) b(f) ON a.f < b.f),
asg AS (SELECT f1, f2, c1.fac AS a1, c2.fac AS a2, c3.fac AS a3, c4.fac AS a4, c1.dist + c2.dist + c3.dist + c4.dist AS cost
  FROM sel JOIN d c1 ON c1.cust = 1 AND c1.fac IN (f1, f2) JOIN d c2 ON c2.cust = 2 AND c2.fac IN (f1, f2) JOIN d c3 ON c3.cust = 3 AND c3.fac IN (f1, f2) JOIN d c4 ON c4.cust = 4 AND c4.fac IN (f1, f2)
  WHERE (c1.fac = f1)::INT + (c2.fac = f1)::INT + (c3.fac = f1)::INT + (c4.fac = f1)::INT = 2)"""


def example(spark) -> Instance:
    arcs = EXAMPLE + [(b, a, w) for a, b, w in EXAMPLE]
    return Instance(from_rows(spark, arcs, EDGES), from_rows(spark, [(i, i) for i in range(1, 5)], CUSTOMERS), from_rows(spark, [(f, f, 2) for f in range(11, 17)], FACILITIES), 2)


@query(EXAMPLE_SQL + " SELECT cust, fac, dist, CAST(row_number() OVER (PARTITION BY cust ORDER BY dist, fac) AS INTEGER) AS nn_rank FROM d")
def example_pairs(spark, sf_dir):
    e = example(spark)
    return graph.nearest_candidates(e.edges, e.customers, e.facilities, 6)[0]


#: The example's job on the order lines: customers and suppliers in four and six groups; an arc never exceeds a way round it.
GROUPS_SQL = "SELECT 1 + o_custkey % 4 AS a, 11 + l_suppkey % 6 AS b, 1000 + sum(l_partkey) % 997 AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2"
TABLE_EXAMPLE_SQL = EXAMPLE_SQL.replace(f"VALUES {', '.join(map(str, EXAMPLE))}", GROUPS_SQL).replace("dist < 40", "dist < 2000")


def table_example(spark, sf_dir) -> Instance:
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey"]).join(load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]), F.col("l_orderkey") == F.col("o_orderkey"))
    arcs = lines.groupBy((1 + F.col("o_custkey") % 4).alias("src"), (11 + F.col("l_suppkey") % 6).alias("dst")).agg((1000 + F.sum("l_partkey") % 997).alias("w"))
    arcs = cut(arcs, "groups")  # 24 rows
    e = example(spark)
    return Instance(arcs.unionByName(arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")), e.customers, e.facilities, e.k)


OPTIMUM = " SELECT CAST(min(cost) AS BIGINT) AS objective, CAST(arg_min(f1, cost) AS BIGINT) AS first, CAST(arg_min(f2, cost) AS BIGINT) AS second FROM asg"


def _best(result) -> DataFrame:
    picks = result.selection.agg(F.min("fac").alias("first"), F.max("fac").alias("second"))
    return result.assignment.agg(F.sum("dist").alias("objective")).crossJoin(picks)  # one row each


def _example_query(name: str, method: str, sql: str | None, table: bool = False, **options):
    def run(spark, sf_dir):
        return _best(solve(table_example(spark, sf_dir) if table else example(spark), method, **options))

    run.__name__ = name
    query(sql)(run)


@query(TABLE_EXAMPLE_SQL + OPTIMUM)
def example_optimum(spark, sf_dir):
    return _best(solve_many({"one": Run(table_example(spark, sf_dir), "exact", {"method": "enumerate"})}))


_example_query("example_branch_and_bound", "exact", TABLE_EXAMPLE_SQL + OPTIMUM, table=True)

#: A heuristic beside the optimum: everybody assigned, both picks, an assignment proven least for the picks, and no better than the optimum.
BESIDE_OPTIMUM = " SELECT CAST(4 AS BIGINT) AS assigned, CAST(2 AS BIGINT) AS picks, CAST(0 AS BIGINT) AS gap, CAST(min(cost) AS BIGINT) AS optimum, true AS not_below FROM asg"


def _example_heuristic(name: str, method: str, **options):
    def run(spark, sf_dir):
        e = table_example(spark, sf_dir)
        r = solve_many({"mine": Run(e, method, options), "best": Run(e, "exact", {"method": "enumerate"})})
        cost = F.sum(F.when(F.col("inst") == "mine", F.col("dist"))).alias("cost")
        cost = r.assignment.agg(F.count_if(F.col("inst") == "mine").alias("assigned"), cost, F.sum(F.when(F.col("inst") == "best", F.col("dist"))).alias("optimum"))
        picks = r.selection.where("inst = 'mine'").agg(F.count(F.lit(1)).alias("picks"))
        gap = r.facts.where("inst = 'mine' and fact = 'final_gap'").select(F.col("value").alias("gap"))
        return cost.crossJoin(picks).crossJoin(gap).select("assigned", "picks", "gap", "optimum", (F.col("cost") >= F.col("optimum")).alias("not_below"))  # one row each

    run.__name__ = name
    query(TABLE_EXAMPLE_SQL + BESIDE_OPTIMUM)(run)


_example_heuristic("example_grow_and_cover", "grow_and_cover")
_example_heuristic("example_average_first", "average_first")
_example_query("example_influence", "influence", None, table=True)
_example_query("example_greedy_fill", "greedy_fill", None, table=True)
_example_heuristic("example_grow_all", "grow_and_cover", growth="all")


@query(
    TABLE_EXAMPLE_SQL
    + """, fac AS (SELECT unnest(range(11, 17)) AS f), least AS (SELECT list_sort([c1.fac, c2.fac, c3.fac, c4.fac]) AS used, c1.dist + c2.dist + c3.dist + c4.dist AS cost FROM d c1 JOIN d c2 ON c1.cust = 1 AND c2.cust = 2 JOIN d c3 ON c3.cust = 3 JOIN d c4 ON c4.cust = 4
  WHERE NOT EXISTS (SELECT 1 FROM fac WHERE (c1.fac = f)::INT + (c2.fac = f)::INT + (c3.fac = f)::INT + (c4.fac = f)::INT > 2) ORDER BY cost, used LIMIT 1),
loads AS (SELECT u, count(*) AS n FROM (SELECT unnest(used) AS u FROM least) GROUP BY u ORDER BY n DESC LIMIT 2)
SELECT CAST(sum(n) AS BIGINT) AS first_covered, CAST(4 AS BIGINT) AS fewest, CAST(4 AS BIGINT) AS most, true AS each_once FROM loads"""
)
def example_rounds(spark, sf_dir):
    """The first round covers what two picks can of the least matching; every round has all customers, rounds count from one."""
    t = solve(table_example(spark, sf_dir)).trace.select("iter", "covered", (F.col("covered") + F.col("uncovered")).alias("customers"))
    once = (F.min("iter") == 1) & (F.max("iter") == F.count(F.lit(1))) & (F.countDistinct("iter") == F.count(F.lit(1)))
    return t.agg(F.max(F.when(F.col("iter") == 1, F.col("covered"))).alias("first_covered"), F.min("customers").alias("fewest"), F.max("customers").alias("most"), once.alias("each_once"))


# ---------------------------------------------------------------- matching
TINY = with_plane(
    2.0,
    FROM_SOURCES
    + """, c AS (SELECT node FROM plane WHERE kind = 'customer' ORDER BY node LIMIT 6), f AS (SELECT node AS fac FROM plane WHERE kind = 'supplier' ORDER BY node LIMIT 3),
  d AS MATERIALIZED (SELECT far.node AS cust, far.fac, dist FROM far JOIN c ON c.node = far.node JOIN f ON f.fac = far.fac),
  k AS (SELECT cust, row_number() OVER (ORDER BY cust) AS i FROM (SELECT DISTINCT cust FROM d)),
  g AS (SELECT 0 AS i, CAST(0 AS BIGINT) AS cost, CAST([] AS BIGINT[]) AS used UNION ALL
    SELECT g.i + 1, cost + dist, list_append(used, d.fac) FROM g JOIN k ON k.i = g.i + 1 JOIN d ON d.cust = k.cust WHERE len(list_filter(used, lambda x: x = d.fac)) < 2)
  SELECT CAST(min(cost) AS BIGINT) AS objective FROM g WHERE i = 6""",
    True,
)


def tiny(spark, sf_dir) -> Instance:
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    f = wl.candidates(nodes, 2, ("supplier",)).orderBy("fac").limit(3)
    return Instance(edges, cut(wl.lowest_customers(nodes, 6)), cut(f), 3)


@query(TINY)
def assign_tiny_enumerated(spark, sf_dir):
    return solve(tiny(spark, sf_dir), "assign").assignment.agg(F.sum("dist").alias("objective"))


@query(TINY)
def assign_tiny_auction(spark, sf_dir):
    t = tiny(spark, sf_dir)
    pairs, _ = graph.nearest_candidates(t.edges, t.customers, t.facilities, 3)
    match, _ = matching.assign(pairs, t.customers.select("cust", F.lit(1).cast("long").alias("d")), t.facilities.select("fac", "cap"))
    return match.agg(F.sum("dist").alias("objective"))


@query("SELECT CAST(count(*) // 10 AS BIGINT) AS assigned, CAST(0 AS BIGINT) AS gap FROM customer")
def assign_certificate_std(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    m = nodes.where("kind = 'customer'").count() // 10
    inst = Instance(edges, wl.uniform_customers(nodes, m), wl.candidates(nodes, 20, ("supplier",)), 10**6)
    r = solve(inst, "assign")
    return r.assignment.agg(F.count(F.lit(1)).alias("assigned")).crossJoin(r.facts.where("fact = 'final_gap'").select(F.col("value").alias("gap")))


@query("SELECT CAST(40 AS BIGINT) AS n, true AS exact")
def assign_auction_certificate(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    c, f = cut(wl.lowest_customers(nodes, 40)), cut(wl.candidates(nodes, 9, ("supplier",)).orderBy("fac").limit(8))
    pairs = cut(graph.nearest_candidates(edges, c, f, 8)[0].select("cust", "fac", "dist"))
    demand = c.select("cust", F.lit(1).cast("long").alias("d"))
    match, prices = matching.assign(pairs, demand, f.select("fac", "cap"))
    row = matching.certificate(cut(match), pairs, cut(prices), demand)
    return row.select("n", (F.col("gap") <= 0).alias("exact"))


# ---------------------------------------------------------------- the main method and the baselines on the derived networks
def _verified(spark, sf_dir, runs: dict[str, Run], customers: DataFrame) -> DataFrame:
    """One row a run: violations by check, whether the objective is at least the sum of nearest distances."""
    first, run = next(iter(runs.items()))
    result = solve_many(runs | {first: Run(run.instance, run.method, {**run.options, "bound": True})})
    bounds = result.facts.where("fact = 'nearest_bound'").agg(F.max("value").alias("bound"))
    out = None
    for name, run in runs.items():
        a, s = result.assignment.where(F.col("inst") == name).drop("inst"), result.selection.where(F.col("inst") == name).drop("inst")
        row = measures.check(a, s, customers, run.instance.k).withColumn("method", F.lit(run.method))
        out = row if out is None else out.unionByName(row)
    out = out.crossJoin(F.broadcast(bounds))  # one row
    return out.select("method", "customers", F.col("not_once").cast("long"), F.col("not_open").cast("long"), F.col("over_capacity").cast("long"), F.col("over_k").cast("long"), (F.col("objective") >= F.col("bound")).alias("above_bound"))


def _expected(m: str, methods: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT '{x}' AS method, CAST({m} AS BIGINT) AS customers, CAST(0 AS BIGINT) AS not_once, CAST(0 AS BIGINT) AS not_open, CAST(0 AS BIGINT) AS over_capacity, CAST(0 AS BIGINT) AS over_k, true AS above_bound" for x in methods)


N10 = "(SELECT (a + b + c) // 10 FROM (SELECT count(*) AS a FROM customer), (SELECT count(*) AS b FROM supplier), (SELECT count(*) AS c FROM part))"


@query(_expected(N10, ["grow_and_cover"]))
def gac_uniform(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    m = nodes.count() // 10
    c = cut(wl.uniform_customers(nodes, m))
    f = cut(wl.candidates(nodes, 20, ("supplier",)))
    return _verified(spark, sf_dir, {"a": Run(Instance(edges, c, f, max(1, min(m // 10, f.count()))))}, c)


@query(_expected(N10, ["grow_and_cover"]))
def gac_sparse_repair(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 1.2)
    m = nodes.count() // 10
    c = cut(wl.uniform_customers(nodes, m))
    return _verified(spark, sf_dir, {"a": Run(Instance(edges, c, cut(wl.candidates(nodes, 4)), m // 2))}, c)


@query(_expected(N10, ["grow_and_cover"]))
def gac_nonuniform(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 1.2)
    m = nodes.count() // 10
    c = cut(wl.uniform_customers(nodes, m))
    return _verified(spark, sf_dir, {"a": Run(Instance(edges, c, cut(wl.candidates(nodes, None)), m // 2))}, c)


@query(_expected("(SELECT count(*) FROM embeddings WHERE vec_id % 5 = 1)", ["grow_and_cover"]))
def gac_directed(spark, sf_dir):
    """Directed arcs to the nearest vectors, with a return arc of ten times the weight so that all can be reached."""
    arcs = nw.knn_arcs(load(spark, sf_dir, "embeddings"))
    back = arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), (F.col("w") * 10).alias("w"))
    nodes = load(spark, sf_dir, "embeddings", ["vec_id"])
    ring = nodes.select(F.col("vec_id").alias("src"), F.pmod(F.col("vec_id") + 1, F.lit(nodes.count())).alias("dst"), F.lit(100_000).cast("long").alias("w"))
    edges = cut(arcs.unionByName(back).unionByName(ring).groupBy("src", "dst").agg(F.min("w").alias("w")))
    c = cut(nodes.where("vec_id % 5 = 1").select(F.col("vec_id").alias("cust"), F.col("vec_id").alias("node")))
    f = cut(nodes.where("vec_id % 5 = 0").select(F.col("vec_id").alias("fac"), F.col("vec_id").alias("node"), F.lit(4).cast("long").alias("cap")))
    return _verified(spark, sf_dir, {"a": Run(Instance(edges, c, f, 2 * c.count() // 5))}, c)


@query(_expected("(SELECT count(*) FROM orders WHERE o_custkey < 30)", ["grow_and_cover"]))
def gac_multi_customer(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    c = cut(load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]).where("o_custkey < 30").select((F.col("o_orderkey") * 10 + 5).alias("cust"), (F.col("o_custkey") * 10 + 1).alias("node")))
    return _verified(spark, sf_dir, {"a": Run(Instance(edges, c, cut(wl.part_candidates(spark, sf_dir, nodes)), max(20, c.count() // 10)))}, c)


VARIANTS = {"grow all": {"growth": "all"}, "ties by id": {"tie": "arbitrary"}, "older bound": {"pruning": "global"}, "no pruning": {"pruning": "none"}, "most attempts": {"fill_rule": "most_attempts"}, "plain repair": {"repair_rule": "plain"}, "greedy matcher": {"matcher": "greedy"}}


@query(_expected("50", ["grow_and_cover"] * (1 + len(VARIANTS))))
def gac_variants(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    c = cut(wl.lowest_customers(nodes, 50))
    inst = Instance(edges, c, cut(wl.candidates(nodes, 12, ("supplier",))), 8)
    return _verified(spark, sf_dir, {"base": Run(inst), **{n: Run(inst, "grow_and_cover", o) for n, o in VARIANTS.items()}}, c)


def _baselines(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    c = cut(wl.lowest_customers(nodes, 60))
    inst = Instance(edges, c, cut(wl.candidates(nodes, 12, ("supplier", "part"), 30)), 10)
    return nodes, inst, c


def _baseline(name: str, method: str, **options):
    def run(spark, sf_dir):
        nodes, inst, c = _baselines(spark, sf_dir)
        extra = {"nodes": nodes} if method == "curve_buckets" else {}
        return _verified(spark, sf_dir, {method: Run(inst, method, {**options, **extra})}, c)

    run.__name__ = name
    query(_expected("60", [method]))(run)


_baseline("baseline_curve", "curve_buckets")
_baseline("baseline_influence", "influence")
_baseline("baseline_greedy_fill", "greedy_fill")
_baseline("baseline_greedy_fill_incremental", "greedy_fill", incremental=True)
_baseline("baseline_random", "random")
_baseline("average_first_plane", "average_first")


@query(with_plane(2.0, OWNED + ", c AS (SELECT node FROM plane WHERE kind = 'customer' ORDER BY node LIMIT 60) SELECT CAST(sum(d // 10000000) AS BIGINT) AS bound FROM lab JOIN c USING (node)", True))
def lower_bound_nearest(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    inst = Instance(edges, wl.lowest_customers(nodes, 60), wl.candidates(nodes, 12, ("supplier",)), 8)
    return solve(inst, "bounds", only=("nearest_bound",)).facts.where("fact = 'nearest_bound'").select(F.col("value").alias("bound"))


@query("SELECT true AS bounds_in_order")
def lower_bound_lagrange(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    inst = Instance(edges, cut(wl.lowest_customers(nodes, 60)), cut(wl.candidates(nodes, 12, ("supplier",))), 8)
    r = solve_many({"low": Run(inst, "bounds", {"only": ("lagrange_bound",)}), "main": Run(inst)})  # side by side
    low = r.facts.where("fact = 'lagrange_bound'").select("value")
    cost = r.assignment.agg(F.sum("dist").alias("cost"))
    return low.crossJoin(cost).select((F.col("value") <= F.col("cost")).alias("bounds_in_order"))


@query("SELECT true AS heuristics_above, true AS methods_agree")
def exact_tiny_plane(spark, sf_dir):
    t = tiny(spark, sf_dir)
    inst = Instance(t.edges, t.customers, t.facilities, 3)
    r = solve_many({"enumerate": Run(inst, "exact", {"method": "enumerate"}), "branch": Run(inst, "exact"), "heuristic": Run(inst)}).objective()
    one = r.groupBy().pivot("inst", ["enumerate", "branch", "heuristic"]).agg(F.max("objective"))
    return one.select((F.col("heuristic") >= F.col("enumerate")).alias("heuristics_above"), (F.col("enumerate") == F.col("branch")).alias("methods_agree"))


@query("SELECT CAST(20 AS BIGINT) AS customers, CAST(0 AS BIGINT) AS uncovered_at_end")
def gac_distributed(spark, sf_dir):
    """The distributed tier end to end on a small instance."""
    from netfacility.operators.distributed import grow_and_cover

    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    f = cut(wl.candidates(nodes, 20, ("supplier",)).orderBy("fac").limit(5))
    got = grow_and_cover(Instance(edges, cut(wl.lowest_customers(nodes, 20)), f, 3))
    return got.assignment.agg(F.count(F.lit(1)).alias("customers")).withColumn("uncovered_at_end", F.lit(got.trace[-1][2]).cast("long"))


# ---------------------------------------------------------------- sequences on the nations
SURPLUS = "(SELECT g, coalesce(sum(cap) FILTER (list_contains(have, f)), 0) - any_value(need) AS sp FROM n JOIN need USING (g) GROUP BY g ORDER BY {order} LIMIT 1)"


@query(
    "WITH RECURSIVE n AS MATERIALIZED (SELECT n_nationkey AS f, n_regionkey AS g, 1 + count(s_suppkey) AS cap FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY 1, 2), "
    "need AS MATERIALIZED (SELECT g, min(cap) AS need FROM n GROUP BY g), s AS (SELECT 0 AS step, (SELECT list(f) FROM n WHERE g = 0) AS have UNION ALL "
    f"SELECT step + 1, list_append(list_filter(have, lambda x: x <> o.f), a.f) FROM s, LATERAL {SURPLUS.format(order='sp, g')} poor, LATERAL {SURPLUS.format(order='sp DESC, g')} rich, "
    "LATERAL (SELECT f FROM n WHERE n.g = rich.g AND list_contains(have, f) ORDER BY cap, f LIMIT 1) o, LATERAL (SELECT f FROM n WHERE n.g = poor.g AND NOT list_contains(have, f) ORDER BY cap DESC, f LIMIT 1) a "
    "WHERE poor.sp < 0 AND step < 50) SELECT CAST(unnest(have) AS BIGINT) AS fac FROM (SELECT have FROM s ORDER BY step DESC LIMIT 1)"
)
def repair_sequence(spark, sf_dir):
    """Plain repair between the regions: nations are candidates with room by their suppliers, and all picks begin in region 0."""
    from netfacility.operators.kernel import repair

    n = load(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"]).join(load(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"]), F.col("n_nationkey") == F.col("s_nationkey"), "left")
    rows = n.groupBy("n_nationkey", "n_regionkey").agg((1 + F.count("s_suppkey")).alias("cap")).orderBy("n_nationkey").collect()  # 25 nations
    comp, cap, need = [r["n_regionkey"] for r in rows], [r["cap"] for r in rows], {}
    for g, c in zip(comp, cap, strict=True):
        need[g] = min(c, need.get(g, c))
    got = repair(comp, cap, need, dict.fromkeys(need, 1), [f for f, g in enumerate(comp) if g == 0], "plain")
    return spark.createDataFrame([(int(rows[f]["n_nationkey"]),) for f in got], "fac long")


STEP = """(SELECT c.pos FROM p c ORDER BY (SELECT min(abs(c.pos - f.pos)) FROM f WHERE {picked}) DESC, c.node LIMIT 1)"""
NEXT = "(SELECT f.pick, f.pos FROM f, (SELECT {far} AS pos) far WHERE NOT ({picked}) ORDER BY abs(f.pos - far.pos), f.pick LIMIT 1)"


def _next(picked: str) -> str:
    return NEXT.format(far=STEP.format(picked=picked), picked=picked)


@query(
    "WITH w AS (SELECT CAST(c_nationkey AS BIGINT) AS node, 1 + sum(c_custkey) % 997 AS w FROM customer GROUP BY 1), "
    "p AS (SELECT node, CAST(coalesce(sum(w) OVER (ORDER BY node ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS pos FROM w), "
    "f AS (SELECT node, pos, row_number() OVER (ORDER BY node) - 1 AS pick FROM p WHERE node % 5 = 2), "
    f"one AS ({_next('f.pick = 0')}), two AS ({_next('f.pick = 0 OR f.pick = (SELECT pick FROM one)')}) "
    "SELECT CAST(2 AS BIGINT) AS step, CAST(pick AS BIGINT) AS pick FROM one UNION ALL SELECT 3, pick FROM two"
)
def fill_to_k_sequence(spark, sf_dir):
    """Top-up on a path of the nations, whose arcs follow from their customers; each fifth nation is a candidate."""
    from netfacility.operators.kernel import Problem, fill_to_k

    w = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]).groupBy(F.col("c_nationkey").cast("long").alias("node")).agg((1 + F.sum("c_custkey") % 997).alias("w"))
    rows = [tuple(r) for r in w.orderBy("node").collect()]  # 25 nations
    nodes = [n for n, _ in rows]
    path = [(a, b, x) for (a, x), b in zip(rows, nodes[1:], strict=False)]
    some = [n for n in nodes if n % 5 == 2]
    p = Problem(*zip(*(path + [(b, a, x) for a, b, x in path]), strict=True), nodes, nodes, some, some, [len(nodes)] * len(some), 3)
    got = fill_to_k(p.net, p.cust_node, p.fac_node, p.matcher().streams, [0], 3)
    return spark.createDataFrame([(i + 2, f) for i, f in enumerate(got)], "step long, pick long")


# ---------------------------------------------------------------- demand and capacity generators
@query(wl.POPULATION_SQL.format(m=100))
def demand_population_quota(spark, sf_dir):
    return wl.population_quota(spark, sf_dir, 100)


@query(
    with_plane(
        2.0,
        OWNED
        + """, cells AS (SELECT node, CAST(d % 10000000 AS BIGINT) AS owner FROM lab WHERE d < 1000000000000000000),
  occ AS (SELECT l_suppkey*10+2 AS owner, count(*) AS occ FROM lineitem GROUP BY 1),
  area AS (SELECT a.owner, b.owner AS neighbour, count(DISTINCT e.src) AS area FROM edges e JOIN cells a ON a.node = e.src JOIN cells b ON b.node = e.dst WHERE a.owner <> b.owner GROUP BY 1, 2),
  o AS (SELECT area.owner, neighbour, area, x.occ, y.occ AS nocc, sum(y.occ) OVER w AS socc, sum(area) OVER w AS sarea FROM area JOIN occ x ON x.owner = area.owner JOIN occ y ON y.owner = neighbour WINDOW w AS (PARTITION BY area.owner))
  SELECT owner, neighbour, CAST((occ*500000*nocc) // socc + (occ*500000*area) // sarea AS BIGINT) AS share FROM o""",
        True,
    )
)
def demand_voronoi_shares(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    cells = cut(graph.cells(edges, wl.candidates(nodes, 20, ("supplier",))))
    occ = load(spark, sf_dir, "lineitem", ["l_suppkey"]).groupBy((F.col("l_suppkey") * 10 + 2).alias("owner")).agg(F.count(F.lit(1)).alias("occ"))
    return wl.occupancy_shares(edges, cells, occ)


@query(wl.DIVERGENCE_SQL)
def demand_flow_divergence(spark, sf_dir):
    return wl.flow_divergence(spark, sf_dir)


@query(f"SELECT node, CAST(24*sum(divergence*divergence) - sum(divergence)*sum(divergence) AS BIGINT) AS variance FROM ({wl.DIVERGENCE_SQL}) GROUP BY node")
def demand_flow_variance(spark, sf_dir):
    return wl.flow_variance(wl.flow_divergence(spark, sf_dir))


@query("SELECT CAST(user_id*10+1 AS BIGINT) AS node, CAST(max(hour(ts)) - min(hour(ts)) + 1 AS BIGINT) AS cap FROM events GROUP BY user_id")
def caps_hours(spark, sf_dir):
    return wl.open_hours(spark, sf_dir)


@query(f"SELECT 1 + {mix_sql('p_partkey*10+3', 9)} % 10 AS cap, count(*) AS n FROM part GROUP BY 1")
def caps_random(spark, sf_dir):
    return nw.plane_nodes(spark, sf_dir).where("kind = 'part'").groupBy((1 + mix(F.col("node"), 9) % 10).alias("cap")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT round(CAST(500 AS DOUBLE) / sum(p_size), 6) AS occupancy FROM part")
def capacity_occupancy(spark, sf_dir):
    return measures.occupancy(500, load(spark, sf_dir, "part", ["p_size"]).select(F.col("p_size").cast("long").alias("cap")))


# ---------------------------------------------------------------- streams in batch form
@query("SELECT CAST(user_id*10+1 AS BIGINT) AS node, CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS start, count(*) AS n FROM events GROUP BY 1, 2")
def hourly_demand_tumbling(spark, sf_dir):
    return flows.tumbling_demand(load(spark, sf_dir, "events"), lateness=None).select("node", F.unix_timestamp("start").alias("start"), "n")


@query("WITH s AS (SELECT user_id, unnest(generate_series(0, 23)) AS b, CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS h FROM events) SELECT CAST(user_id*10+1 AS BIGINT) AS node, h - b*3600 AS start, count(*) AS n FROM s GROUP BY 1, 2")
def hourly_demand_sliding(spark, sf_dir):
    return flows.sliding_demand(load(spark, sf_dir, "events"), lateness=None).select("node", F.unix_timestamp("start").alias("start"), "n")


@query(
    "WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), "
    "s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM e) SELECT CAST(user_id*10+1 AS BIGINT) AS node, count(*) AS n FROM s GROUP BY user_id, s"
)
def presence_sessions(spark, sf_dir):
    return flows.sessions(load(spark, sf_dir, "events"), lateness=None).select("node", "n")


# ---------------------------------------------------------------- relational operators
def _asof_orders(spark, sf_dir, o):
    e = load(spark, sf_dir, "events", ["event_id", "ts", "user_id"])
    o = o.select("o_orderkey", F.col("o_custkey").alias("user_id"), F.expr("timestamp_ntz '2024-01-15 00:00:00' + make_dt_interval(cast(o_orderkey % 10 as int))").alias("ts")).join(e.select("user_id").distinct(), "user_id", "left_semi")
    ordered = e.groupBy("user_id", "ts").agg(F.max("event_id").alias("event_id"))
    return asof(o, ordered, "user_id", "ts", "event_id").select("o_orderkey", "event_id")


def _open_hours(lines, parts):
    s = parts.select("p_partkey", F.col("p_size").alias("a"), (F.col("p_size") + 3).alias("b"))
    return interval_join(lines, s, "l_quantity", "a", "b", 5).select("l_orderkey", "l_linenumber", "p_partkey")


@query(
    "SELECT o_orderkey, (SELECT arg_max(event_id, (ts, event_id)) FROM events WHERE user_id = o_custkey AND ts <= TIMESTAMP '2024-01-15 00:00:00' + INTERVAL (o_orderkey % 10) DAY) AS event_id "
    "FROM orders WHERE o_orderkey % 10 = 3 AND o_custkey IN (SELECT user_id FROM events)"
)
def asof_facility_for_order(spark, sf_dir):
    return _asof_orders(spark, sf_dir, load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]).where("o_orderkey % 10 = 3"))


@query("WITH s AS (SELECT p_partkey, p_size AS a, p_size + 3 AS b FROM part WHERE p_partkey < 40) SELECT l_orderkey, l_linenumber, p_partkey FROM lineitem JOIN s ON l_quantity BETWEEN a AND b WHERE l_orderkey < 200")
def interval_open_hours(spark, sf_dir):
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_quantity"]).where("l_orderkey < 200")
    return _open_hours(lines, load(spark, sf_dir, "part", ["p_partkey", "p_size"]).where("p_partkey < 40"))


UNREACHED = 10**11  # the SQL's distance of a customer that no supplier reaches: farther than all others


@query(with_plane(2.0, OWNED + " SELECT node, CAST(d // 10000000 AS BIGINT) AS dist FROM lab JOIN plane USING (node) WHERE kind = 'customer' ORDER BY dist DESC, node LIMIT 20", True))
def top_customers_by_distance(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    d = graph.cells(edges, wl.candidates(nodes, 20, ("supplier",)))
    far = F.coalesce("dist", F.lit(UNREACHED)).alias("dist")
    return nodes.where("kind = 'customer'").select("node").join(d, "node", "left").select("node", far).orderBy(F.desc("dist"), "node").limit(20)


@query(f"WITH e AS ({nw.COMMERCE_SQL}) SELECT CAST(src % 10 AS INTEGER) AS a, CAST(dst % 10 AS INTEGER) AS b, count(*) AS arcs, CAST(sum(w) AS BIGINT) AS weight, CAST(GROUPING(src % 10, dst % 10) AS BIGINT) AS level FROM e GROUP BY CUBE (src % 10, dst % 10)")
def cube_weight(spark, sf_dir):
    e = nw.commerce_edges(spark, sf_dir).select((F.col("src") % 10).cast("int").alias("a"), (F.col("dst") % 10).cast("int").alias("b"), "w")
    return e.cube("a", "b").agg(F.count(F.lit(1)).alias("arcs"), F.sum("w").alias("weight"), F.grouping_id().alias("level"))


# ---------------------------------------------------------------- experiment workloads (rows only: wall-clock and heuristics)
def _workload(name: str):
    def run(spark, sf_dir):
        return wl.quality_table(spark, sf_dir, name)

    run.__name__ = f"workload_{name.lower()}"
    QUERIES[run.__name__] = run


for _name in wl.WORKLOADS:
    _workload(_name)


@query()
def round_statistics(spark, sf_dir):
    """Every round until all customers are covered or nobody can ask for more."""
    return measures.round_deltas(solve_many(wl.workload(spark, sf_dir, "W18", max_work=None)).trace)


# ---------------------------------------------------------------- the same over whole tables (rows only: SQL for them is too slow or not possible)
def _share(spark, sf_dir):
    """A tenth of all nodes as customers, every node a candidate, as in W1."""
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    m = max(1, nodes.count() // 10)
    return nodes, wl.instance(nodes, edges, m, max(1, m // 10), 20)


@query()
def gac_multi_customer_whole(spark, sf_dir):
    """Orders of a customer's node that no part can be reached from stay unplaced: they are counted in not_once."""
    nodes, edges = wl.network(spark, sf_dir, "plane", 2.0)
    c = cut(wl.order_customers(spark, sf_dir).join(nodes.select("node"), "node").select("cust", "node"))
    return _verified(spark, sf_dir, {"a": Run(Instance(edges, c, cut(wl.part_candidates(spark, sf_dir, nodes)), max(20, c.count() // 10)), options={"leave": True})}, c)


@query()
def gac_variants_whole(spark, sf_dir):
    _, inst = _share(spark, sf_dir)
    return _verified(spark, sf_dir, {"base": Run(inst), **{n: Run(inst, "grow_and_cover", o) for n, o in VARIANTS.items()}}, inst.customers)


def _baseline_whole(name: str, method: str, **options):
    def run(spark, sf_dir):
        nodes, inst = _share(spark, sf_dir)
        extra = {"nodes": nodes} if method == "curve_buckets" else {}
        return _verified(spark, sf_dir, {method: Run(inst, method, {**options, **extra})}, inst.customers)

    run.__name__ = f"{name}_whole"
    query()(run)


_baseline_whole("baseline_curve", "curve_buckets")
_baseline_whole("baseline_influence", "influence")
_baseline_whole("baseline_greedy_fill", "greedy_fill")
_baseline_whole("baseline_greedy_fill_incremental", "greedy_fill", incremental=True)
_baseline_whole("baseline_random", "random")
_baseline_whole("average_first_plane", "average_first")


@query()
def lower_bounds_whole(spark, sf_dir):
    return solve(_share(spark, sf_dir)[1], "bounds").facts.select("fact", "value")


@query()
def asof_facility_for_order_whole(spark, sf_dir):
    return _asof_orders(spark, sf_dir, load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]))


@query()
def interval_open_hours_whole(spark, sf_dir):
    return _open_hours(load(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_quantity"]), load(spark, sf_dir, "part", ["p_partkey", "p_size"]))


from netfacility.plans import report_queries  # noqa: E402, F401  (adds its queries here)
