"""Relational forms around reports, statistics and planning, over whole tables, each with its SQL."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Observation, Window
from pyspark.sql import functions as F

from netfacility.functions.portable import mix, mix_sql
from netfacility.functions.udtfs import register
from netfacility.operators import cover, graph, measures
from netfacility.plans import planner
from netfacility.plans import workloads as wl
from netfacility.plans.queries import FROM_SOURCES, KEYED, SQL, TABLE_EXAMPLE_SQL, plane_edges_sql, query, supplier_match, with_plane
from netfacility.plans.runtime import cut
from netfacility.sources import networks as nw
from netfacility.sources.tables import load


# ---------------------------------------------------------------- predicates, joins, nulls
@query("""SELECT count(*) FILTER (c_mktsegment IN ('BUILDING', 'MACHINERY')) AS in_two, count(*) FILTER (c_acctbal BETWEEN 0 AND 1000) AS between_two,
count(*) FILTER (c_name LIKE '%1') AS like_one, count(*) FILTER (regexp_matches(c_name, '[0-4]$')) AS low_digit, count(*) FILTER (nullif(c_nationkey, 3) IS NOT DISTINCT FROM NULL) AS null_safe FROM customer""")
def predicate_counts(spark, sf_dir):
    c = load(spark, sf_dir, "customer", ["c_name", "c_mktsegment", "c_acctbal", "c_nationkey"])
    no_three = F.nullif(F.col("c_nationkey"), F.lit(3))
    tests = {"in_two": F.col("c_mktsegment").isin("BUILDING", "MACHINERY"), "between_two": F.col("c_acctbal").between(0, 1000), "like_one": F.col("c_name").like("%1"), "low_digit": F.col("c_name").rlike("[0-4]$"), "null_safe": no_three.eqNullSafe(F.lit(None))}
    return c.agg(*[F.count_if(t).alias(n) for n, t in tests.items()])


@query("""SELECT l_returnflag, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY l_returnflag""")
def hash_join_by_flag(spark, sf_dir):
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_returnflag", "l_linenumber"])
    joined = lines.join(load(spark, sf_dir, "orders", ["o_orderkey"]).hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.sum("l_linenumber").alias("total"))


@query("SELECT a.r_name AS one, b.r_name AS other, (SELECT count(*) FROM nation WHERE n_regionkey IN (a.r_regionkey, b.r_regionkey)) AS nations FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey")
def region_pairs(spark, sf_dir):
    """Pairs by a nested loop: five rows a side, checked."""
    r = load(spark, sf_dir, "region").select("r_regionkey", "r_name")
    if r.limit(101).count() > 100:
        raise ValueError("too many regions for all pairs")
    sizes = load(spark, sf_dir, "nation").groupBy(F.col("n_regionkey").alias("r_regionkey")).agg(F.count(F.lit(1)).alias("n"))
    r = r.join(sizes, "r_regionkey", "left").select("r_regionkey", "r_name", F.coalesce("n", F.lit(0)).alias("n"))
    a, b = (r.select(*[F.col(c).alias(f"{side}_{c}") for c in r.columns]) for side in "ab")
    return a.crossJoin(F.broadcast(b)).where("a_r_regionkey < b_r_regionkey").select(F.col("a_r_name").alias("one"), F.col("b_r_name").alias("other"), (F.col("a_n") + F.col("b_n")).alias("nations"))


@query("SELECT n_name, CAST(coalesce(nullif(count(s_suppkey), 0), -1) AS BIGINT) AS suppliers, CASE WHEN max(s_acctbal) IS NOT NULL THEN 'some' ELSE 'none' END AS has FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY n_name")
def null_rules(spark, sf_dir):
    n = load(spark, sf_dir, "nation").join(load(spark, sf_dir, "supplier"), F.col("s_nationkey") == F.col("n_nationkey"), "left")
    return n.groupBy("n_name").agg(F.coalesce(F.nullif(F.count("s_suppkey"), F.lit(0)), F.lit(-1)).alias("suppliers"), F.nvl2(F.max("s_acctbal"), F.lit("some"), F.lit("none")).alias("has"))


# ---------------------------------------------------------------- aggregates and statistics
@query("""WITH r AS (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders)
SELECT o_custkey, string_agg(CAST(o_orderkey AS VARCHAR), ',' ORDER BY r) AS top FROM r WHERE r <= 3 GROUP BY o_custkey""")
def top_lists(spark, sf_dir):
    """The three dearest orders of every customer as one list; cut to three rows a key before anything is gathered."""
    o = load(spark, sf_dir, "orders", ["o_custkey", "o_orderkey", "o_totalprice"])
    top = planner.partial_topk(o, "o_custkey", [F.desc("o_totalprice"), F.col("o_orderkey")], 3)
    ordered = F.slice(F.array_sort(F.collect_list(F.struct((-F.col("o_totalprice")).alias("p"), "o_orderkey"))), 1, 3)
    return top.groupBy("o_custkey").agg(F.array_join(F.transform(ordered, lambda x: x["o_orderkey"].cast("string")), ",").alias("top"))


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, true AS estimate_within_tenth FROM lineitem GROUP BY l_returnflag")
def distinct_counts(spark, sf_dir):
    g = load(spark, sf_dir, "lineitem", ["l_returnflag", "l_partkey"]).dropDuplicates().groupBy("l_returnflag")
    g = g.agg(F.countDistinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.02).alias("about"))
    return g.select("l_returnflag", "parts", (F.abs(F.col("about") - F.col("parts")) <= 0.1 * F.col("parts")).alias("estimate_within_tenth"))


@query("SELECT l_linestatus, l_returnflag AS flag, count(*) AS n FROM lineitem GROUP BY 1, 2")
def wide_and_long(spark, sf_dir):
    """Method-table form and back: one column a flag, then one row a flag again."""
    flags = ["A", "N", "R"]
    wide = load(spark, sf_dir, "lineitem", ["l_linestatus", "l_returnflag"]).groupBy("l_linestatus").pivot("l_returnflag", flags).agg(F.count(F.lit(1)))
    return wide.unpivot("l_linestatus", flags, "flag", "n").where("n is not null")


STATS = """SELECT kind, count(*) AS n, round(avg(w), 4) AS mean, round(stddev_samp(w), 4) AS deviation, round(quantile_cont(w, 0.5), 4) AS median, round(quantile_cont(w, 0.9), 4) AS p90, round(corr(w, q), 6) AS correlation FROM s GROUP BY kind"""


@query(f"WITH s AS (SELECT o_orderstatus AS kind, o_totalprice AS w, CAST(o_custkey AS DOUBLE) AS q FROM orders) {STATS}")
def price_statistics(spark, sf_dir):
    o = load(spark, sf_dir, "orders", ["o_orderstatus", "o_totalprice", "o_custkey"]).select(F.col("o_orderstatus").alias("kind"), F.col("o_totalprice").alias("w"), F.col("o_custkey").cast("double").alias("q"))
    part = F.percentile("w", F.array(F.lit(0.5), F.lit(0.9)))
    g = o.groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.avg("w").alias("mean"), F.stddev_samp("w").alias("deviation"), part.alias("p"), F.corr("w", "q").alias("correlation"))
    return g.select("kind", "n", F.round("mean", 4).alias("mean"), F.round("deviation", 4).alias("deviation"), F.round(F.col("p")[0], 4).alias("median"), F.round(F.col("p")[1], 4).alias("p90"), F.round("correlation", 6).alias("correlation"))


@query("SELECT CAST(floor(o_totalprice / 50000) AS BIGINT) AS bin, count(*) AS n FROM orders GROUP BY 1")
def price_histogram(spark, sf_dir):
    return load(spark, sf_dir, "orders", ["o_totalprice"]).groupBy(F.floor(F.col("o_totalprice") / 50000).alias("bin")).agg(F.count(F.lit(1)).alias("n"))


# ---------------------------------------------------------------- windows
@query("""SELECT c_custkey, rank() OVER w AS rank_no, dense_rank() OVER w AS dense_no, ntile(4) OVER v AS quarter, round(percent_rank() OVER w, 6) AS share_below, round(cume_dist() OVER w, 6) AS share_upto
FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment), v AS (PARTITION BY c_nationkey ORDER BY c_mktsegment, c_custkey)""")
def ranks_by_nation(spark, sf_dir):
    c = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey", "c_mktsegment"])
    w = Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    v = Window.partitionBy("c_nationkey").orderBy("c_mktsegment", "c_custkey")
    return c.select("c_custkey", F.rank().over(w).alias("rank_no"), F.dense_rank().over(w).alias("dense_no"), F.ntile(4).over(v).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("share_below"), F.round(F.cume_dist().over(w), 6).alias("share_upto"))


@query("""SELECT event_id, lead(event_id) OVER w AS next_id, lag(event_id) OVER w AS last_id, first_value(event_id) OVER w AS first_id, nth_value(event_id, 2) OVER w AS second_id,
last_value(event_id) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS end_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)""")
def neighbours_in_stream(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_id", "user_id"])
    w = Window.partitionBy("user_id").orderBy("event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return e.select("event_id", F.lead("event_id").over(w).alias("next_id"), F.lag("event_id").over(w).alias("last_id"), F.first_value("event_id").over(w).alias("first_id"), F.nth_value("event_id", 2).over(w).alias("second_id"), F.last_value("event_id").over(whole).alias("end_id"))


@query("SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 3 PRECEDING AND 3 FOLLOWING) AS similar, CAST(sum(p_size) OVER (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM part")
def frames_by_brand(spark, sf_dir):
    p = load(spark, sf_dir, "part", ["p_partkey", "p_brand", "p_size"])
    near = Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-3, 3)
    upto = Window.partitionBy("p_brand").orderBy(F.desc("p_size"), "p_partkey").rowsBetween(Window.unboundedPreceding, 0)
    return p.select("p_partkey", F.count(F.lit(1)).over(near).alias("similar"), F.sum("p_size").over(upto).alias("running"))


# ---------------------------------------------------------------- strings, maps, documents, recursion
@query(r"""SELECT regexp_extract(url, '^https?://([^/]+)', 1) AS host, count(*) AS pages, lpad(CAST(count(*) AS VARCHAR), 6, '0') AS padded FROM pages GROUP BY 1""")
def hosts_of_pages(spark, sf_dir):
    host = F.coalesce(F.parse_url(F.col("url"), F.lit("HOST")), F.regexp_extract("url", r"^https?://([^/]+)", 1))
    g = load(spark, sf_dir, "pages", ["url"]).groupBy(host.alias("host")).agg(F.count(F.lit(1)).alias("pages"))
    return g.select("host", "pages", F.lpad(F.col("pages").cast("string"), 6, "0").alias("padded"))


@query("WITH f AS (SELECT p_brand, CAST(split_part(p_brand, '#', 2) AS INTEGER) AS no, count(*) AS n, max(p_size) AS top FROM part GROUP BY p_brand) SELECT no % 5 AS cluster, string_agg(concat_ws(':', p_brand, CAST(n AS VARCHAR)), ',' ORDER BY p_brand) AS brands, arg_max(p_brand, (top, p_brand)) AS widest FROM f GROUP BY 1")
def brand_maps(spark, sf_dir):
    """Counts of brands (some tens) as a map a cluster, read back in key order; the widest by struct order."""
    p = load(spark, sf_dir, "part", ["p_brand", "p_size"]).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), F.max("p_size").alias("top"))
    p = p.withColumn("cluster", F.split_part("p_brand", F.lit("#"), F.lit(2)).cast("int") % 5)
    g = p.groupBy("cluster").agg(F.map_from_entries(F.collect_list(F.struct("p_brand", "n"))).alias("m"), F.max_by("p_brand", F.struct("top", "p_brand")).alias("widest"))
    text = F.array_join(F.transform(F.array_sort(F.map_keys("m")), lambda k: F.concat_ws(":", k, F.element_at("m", k).cast("string"))), ",")
    return g.select("cluster", text.alias("brands"), "widest")


@query("SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k, true AS agree FROM events GROUP BY event_type")
def json_forms(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["event_type", "props"])
    e = e.select("event_type", F.get_json_object("props", "$.k").cast("long").alias("a"), F.from_json("props", "k long")["k"].alias("b"), F.expr("try_variant_get(parse_json(props), '$.k', 'bigint')").alias("c"))
    e = e.withColumn("d", F.get_json_object(F.to_json(F.struct(F.col("a").alias("k"))), "$.k").cast("long"))
    same = F.col("a").eqNullSafe(F.col("b")) & F.col("a").eqNullSafe(F.col("c")) & F.col("a").eqNullSafe(F.col("d"))
    return e.groupBy("event_type").agg(F.sum("a").alias("k"), F.bool_and(same).alias("agree"))


#: Search widths that double from the span of the orders' customers.
RECURSION = "WITH RECURSIVE r(n, width) AS (SELECT 0, CAST(max(o_custkey) - min(o_custkey) + 1 AS BIGINT) FROM orders UNION ALL SELECT n + 1, width * 2 FROM r WHERE n < 20) SELECT n, width FROM r"


@query(RECURSION)
def recursive_widths(spark, sf_dir):
    return spark.sql(RECURSION.replace("FROM orders", "FROM {orders}"), orders=load(spark, sf_dir, "orders", ["o_custkey"]))


# ---------------------------------------------------------------- plan control, sampling, metrics
@query(f"WITH e AS ({nw.COMMERCE_SQL}), d AS (SELECT src, count(*) AS n FROM e GROUP BY src) SELECT count(*) AS relaxed, CAST(sum(w) AS BIGINT) AS weight FROM e JOIN d USING (src)")
def salted_hubs(spark, sf_dir):
    """All nodes relaxed once, with the arcs of hubs dealt over salts."""
    edges = nw.commerce_edges(spark, sf_dir)
    front = edges.select(F.col("src").alias("node")).distinct()
    return planner.salt_hubs(front, edges.hint("rebalance"), 8, 30).agg(F.count(F.lit(1)).alias("relaxed"), F.sum("w").alias("weight"))


@query(f"SELECT l_returnflag AS flag, count(*) AS n, count(*) FILTER ({mix_sql('l_orderkey', 7)} % 100 < 10) AS tenth FROM lineitem WHERE l_returnflag = 'A' GROUP BY 1")
def sampling_forms(spark, sf_dir):
    """One stratum kept whole by sampleBy, and a repeatable tenth by hash: sampling is the feature here."""
    lines = load(spark, sf_dir, "lineitem", ["l_returnflag", "l_orderkey"]).sampleBy("l_returnflag", {"A": 1.0}, seed=1)
    return lines.groupBy(F.col("l_returnflag").alias("flag")).agg(F.count(F.lit(1)).alias("n"), F.count_if(mix(F.col("l_orderkey"), 7) % 100 < 10).alias("tenth"))


@query("SELECT count(*) AS rows_seen, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem")
def observed_metrics(spark, sf_dir):
    """Counters that ride along with a job over the rows."""
    seen = Observation("lines")
    lines = load(spark, sf_dir, "lineitem", ["l_linenumber"]).observe(seen, F.count(F.lit(1)).alias("rows_seen"), F.sum("l_linenumber").alias("total"))
    lines.write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(seen.get["rows_seen"], seen.get["total"])], "rows_seen long, total long")


# ---------------------------------------------------------------- functions of users
@query("WITH c AS (SELECT c_nationkey AS nation, count(*) AS customers FROM customer GROUP BY 1), s AS (SELECT s_nationkey AS nation, count(*) AS suppliers FROM supplier GROUP BY 1) SELECT nation, customers, suppliers, customers > 20 * suppliers AS is_short FROM c JOIN s USING (nation)")
def cogrouped_balance(spark, sf_dir):
    """Customers against capacity by nation: counted first, so a cogroup holds one row a side."""
    c = load(spark, sf_dir, "customer", ["c_nationkey"]).groupBy(F.col("c_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("customers"))
    s = load(spark, sf_dir, "supplier", ["s_nationkey"]).groupBy(F.col("s_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("suppliers"))

    def both(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        out = a.merge(b, on="nation")
        out["is_short"] = out["customers"] > 20 * out["suppliers"]
        return out[["nation", "customers", "suppliers", "is_short"]]

    return c.groupBy("nation").cogroup(s.groupBy("nation")).applyInPandas(both, "nation int, customers long, suppliers long, is_short boolean")


@query("SELECT count(*) AS customers, true AS same_key FROM customer")
def arrow_functions(spark, sf_dir):
    """A partition map over Arrow batches and a scalar function, against the Column forms."""
    nodes = nw.plane_nodes(spark, sf_dir).where("kind = 'customer'").select("x", "y")

    @F.pandas_udf("long")
    def sum_of(x: pd.Series, y: pd.Series) -> pd.Series:
        return x + y

    def add(batches):
        for b in batches:
            yield pa.record_batch([pc.add(b.column("x"), b.column("y")), b.column("both"), b.column("column_sum")], names=["mapped", "both", "column_sum"])

    n = nodes.withColumn("both", sum_of("x", "y")).withColumn("column_sum", F.col("x") + F.col("y"))
    n = n.mapInArrow(add, "mapped long, both long, column_sum long")
    return n.agg(F.count(F.lit(1)).alias("customers"), F.bool_and((F.col("mapped") == F.col("both")) & (F.col("both") == F.col("column_sum"))).alias("same_key"))


@query("WITH r AS (SELECT s_nationkey AS nation, s_suppkey, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) AS r FROM supplier) SELECT nation, CAST(sum(s_suppkey) AS BIGINT) AS least_two FROM r WHERE r <= 2 GROUP BY nation")
def grouped_aggregate(spark, sf_dir):
    @F.pandas_udf("long")
    def least_two(v: pd.Series) -> int:
        return int(v.nsmallest(2).sum())

    s = load(spark, sf_dir, "supplier", ["s_nationkey", "s_suppkey"])
    top = planner.partial_topk(s, "s_nationkey", [F.col("s_suppkey")], 2)
    return top.groupBy(F.col("s_nationkey").alias("nation")).agg(least_two("s_suppkey").alias("least_two"))


@query(f"SELECT CAST({mix_sql('c_custkey', 7)} AS BIGINT) AS key, c_custkey // 10 AS cell FROM customer")
def sql_functions(spark, sf_dir):
    register(spark)
    load(spark, sf_dir, "customer", ["c_custkey"]).createOrReplaceTempView("customers_of_sql")
    return spark.sql("SELECT mix_key(c_custkey, 7) AS key, grid_cell(c_custkey, 10) AS cell FROM customers_of_sql")


# ---------------------------------------------------------------- methods and measures that had no query
PICKED = """, m AS MATERIALIZED (SELECT node AS cust, fac FROM near JOIN plane USING (node) WHERE kind = 'customer' AND nn_rank <= 3),
  pick(no, fac, gain, done) AS (SELECT 0, CAST(0 AS BIGINT), CAST(0 AS BIGINT), CAST([] AS BIGINT[])
    UNION ALL SELECT no + 1, b.fac, b.gain, list_append(done, b.fac) FROM pick, LATERAL (
      SELECT fac, count(*) AS gain FROM m WHERE cust NOT IN (SELECT cust FROM m WHERE list_contains(pick.done, fac)) GROUP BY fac ORDER BY gain DESC, {tie} fac LIMIT 1) b WHERE no < 6)"""


@query(with_plane(2.0, FROM_SOURCES + PICKED.format(tie="") + " SELECT DISTINCT cust, CAST(2 AS BIGINT) AS d FROM m WHERE cust NOT IN (SELECT m.cust FROM m JOIN pick USING (fac))", True))
def growth_first_round(spark, sf_dir):
    """Customers whom the first six picks leave uncovered ask for one candidate more."""
    from netfacility.operators.distributed import growth_vector

    match = supplier_match(spark, sf_dir)
    _, uncovered = cover.greedy_cover(match, 6)
    demand = match.select("cust").distinct().withColumn("d", F.lit(1).cast("long"))
    reach = match.groupBy("cust").agg(F.count(F.lit(1)).alias("reach"))
    return growth_vector(demand, uncovered, reach).where("d > 1").select("cust", "d")


@query(with_plane(2.0, FROM_SOURCES + PICKED.format(tie="CASE WHEN fac % 20 = 2 THEN 5 ELSE -1 END,") + " SELECT CAST(no AS INTEGER) AS pick_no, fac, gain FROM pick WHERE no > 0", True))
def cover_ties_recency(spark, sf_dir):
    """Of equal gains the candidate picked least recently wins: every second supplier counts as picked in round 5."""
    match = supplier_match(spark, sf_dir)
    last = match.select("fac").distinct().where("fac % 20 = 2").withColumn("iter", F.lit(5))
    return cover.greedy_cover(match, 6, last)[0].select("pick_no", "fac", "gain")


@query(with_plane(1.2, KEYED + f", s AS (SELECT node, 1 + {mix_sql('node', 9)} % 10 AS cap FROM plane WHERE kind = 'supplier'), a AS (SELECT comp, sum(cap) AS cap_sum FROM s JOIN comps USING (node) GROUP BY comp), b AS (SELECT comp, count(*) AS n_cust FROM plane JOIN comps USING (node) WHERE kind = 'customer' GROUP BY comp) SELECT comp, CAST(coalesce(cap_sum, 0) AS BIGINT) AS cap_sum, CAST(coalesce(n_cust, 0) AS BIGINT) AS n_cust, CAST(coalesce(cap_sum, 0) - coalesce(n_cust, 0) AS BIGINT) AS p FROM a FULL JOIN b USING (comp)", True))
def component_surplus(spark, sf_dir):
    nodes, edges = wl.network(spark, sf_dir, "plane", 1.2)
    comp = cut(graph.components(edges, nodes))
    customers = nodes.where("kind = 'customer'").select(F.col("node").alias("cust"), "node")
    return measures.surplus(None, wl.candidates(nodes, None, ("supplier",)), comp, customers)


@query(" UNION ALL ".join(f"(WITH {plane_edges_sql(a)[1]}, edges AS ({plane_edges_sql(a)[0]}) SELECT CAST({a} AS DOUBLE) AS alpha, round(CAST(count(*) AS DOUBLE) / count(DISTINCT src), 6) AS mean_degree FROM edges)" for a in (1.2, 1.5, 2.0)))
def measured_degree(spark, sf_dir):
    """Mean degree that each density parameter gives, as the axis of density experiments."""
    rows = None
    for alpha in (1.2, 1.5, 2.0):
        one = measures.network_stats(nw.plane_edges(spark, sf_dir, alpha)).select(F.lit(alpha).alias("alpha"), "mean_degree")
        rows = one if rows is None else rows.unionByName(one)
    return rows


# the worked example: the influence baseline picks and assigns by its definition in SQL
INFLUENCE = """, one AS (SELECT fac FROM d GROUP BY fac ORDER BY count(*) DESC, sum(dist), fac LIMIT 1),
near AS (SELECT cust, dist FROM d JOIN one USING (fac)),
gains AS (SELECT d.fac, count(*) FILTER (d.dist < near.dist) AS n, coalesce(sum(d.dist) FILTER (d.dist < near.dist), 0) AS total FROM d JOIN near USING (cust) WHERE d.fac NOT IN (SELECT fac FROM one) GROUP BY d.fac),
two AS (SELECT fac FROM gains ORDER BY n DESC, total, fac LIMIT 1)
SELECT CAST(min(cost) AS BIGINT) AS objective, CAST(min(f1) AS BIGINT) AS first, CAST(min(f2) AS BIGINT) AS second FROM asg JOIN one ON true JOIN two ON true WHERE f1 = least(one.fac, two.fac) AND f2 = greatest(one.fac, two.fac)"""
SQL["example_influence"] = TABLE_EXAMPLE_SQL + INFLUENCE
