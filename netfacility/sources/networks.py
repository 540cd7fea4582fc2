"""Networks derived from the given tables: plane, clusters, commerce, vectors; each with SQL text of the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netfacility.functions.portable import mix, mix_sql
from netfacility.functions.spatial import cell, sqdist
from netfacility.sources.tables import load, to_undirected

SIDE = 1_000_000
KINDS = {"customer": 1, "supplier": 2, "part": 3, "hub": 4}


def base_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """node, kind, cluster25 of every customer, supplier and part."""
    c = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]).select((F.col("c_custkey") * 10 + 1).alias("node"), F.lit("customer").alias("kind"), F.col("c_nationkey").cast("int").alias("c25"))
    s = load(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"]).select((F.col("s_suppkey") * 10 + 2).alias("node"), F.lit("supplier").alias("kind"), F.col("s_nationkey").cast("int").alias("c25"))
    p = load(spark, sf_dir, "part", ["p_partkey", "p_brand"]).select((F.col("p_partkey") * 10 + 3).alias("node"), F.lit("part").alias("kind"), (F.split_part("p_brand", F.lit("#"), F.lit(2)).cast("int") - 1).alias("c25"))
    return c.unionByName(s).unionByName(p)


BASE_SQL = """SELECT CAST(c_custkey*10+1 AS BIGINT) AS node, 'customer' AS kind, CAST(c_nationkey AS INTEGER) AS c25 FROM customer
UNION ALL SELECT CAST(s_suppkey*10+2 AS BIGINT), 'supplier', CAST(s_nationkey AS INTEGER) FROM supplier
UNION ALL SELECT CAST(p_partkey*10+3 AS BIGINT), 'part', CAST(CAST(split_part(p_brand,'#',2) AS INTEGER)-1 AS INTEGER) FROM part"""


def plane_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = base_nodes(spark, sf_dir)
    return b.select("node", (mix(F.col("node"), 1) % SIDE).alias("x"), (mix(F.col("node"), 2) % SIDE).alias("y"), "kind", F.lit(0).alias("cluster"))


PLANE_NODES_SQL = f"SELECT node, CAST({mix_sql('node', 1)} % {SIDE} AS BIGINT) AS x, CAST({mix_sql('node', 2)} % {SIDE} AS BIGINT) AS y, kind, 0 AS cluster FROM ({BASE_SQL})"


def spread(clusters: int, sigma_scale: float = 1.0) -> int:
    """Width of one uniform term: four of them make a deviation of side / sqrt(clusters) * sigma_scale."""
    return int(SIDE / clusters**0.5 * sigma_scale * 3**0.5)


def cluster_nodes(spark: SparkSession, sf_dir: str, clusters: int = 25, sigma_scale: float = 1.0) -> DataFrame:
    u = spread(clusters, sigma_scale)
    b = base_nodes(spark, sf_dir)
    if clusters == 25:
        b = b.select("node", "kind", F.col("c25").alias("cluster"))
        hubs = load(spark, sf_dir, "nation", ["n_nationkey"]).select(F.col("n_nationkey").cast("int").alias("cluster"))
    else:
        regions = load(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"]).select(F.col("n_nationkey").cast("int").alias("c25"), F.col("n_regionkey").cast("int").alias("cluster"))
        b = b.join(F.broadcast(regions), "c25").select("node", "kind", "cluster")  # 25 rows
        hubs = load(spark, sf_dir, "region", ["r_regionkey"]).select(F.col("r_regionkey").cast("int").alias("cluster"))

    def place(axis: int):
        centre = mix(F.lit(1000) + F.col("cluster"), 3 + axis) % SIDE
        offset = sum((mix(F.col("node"), 11 + 4 * axis + j) % u for j in range(4)), F.lit(0).cast("long")) - 2 * u
        return centre + offset

    nodes = b.select("node", place(0).alias("x"), place(1).alias("y"), "kind", "cluster")
    centres = hubs.select((F.col("cluster").cast("long") * 10 + 4).alias("node"), (mix(F.lit(1000) + F.col("cluster"), 3) % SIDE).alias("x"), (mix(F.lit(1000) + F.col("cluster"), 4) % SIDE).alias("y"), F.lit("hub").alias("kind"), "cluster")
    return nodes.unionByName(centres)


def cluster_nodes_sql(clusters: int = 25, sigma_scale: float = 1.0) -> str:
    u = spread(clusters, sigma_scale)
    base = f"SELECT node, kind, c25 AS cluster FROM ({BASE_SQL})" if clusters == 25 else f"SELECT node, kind, CAST(n_regionkey AS INTEGER) AS cluster FROM ({BASE_SQL}) JOIN nation ON n_nationkey = c25"
    hubs = "SELECT CAST(n_nationkey AS INTEGER) AS cluster FROM nation" if clusters == 25 else "SELECT CAST(r_regionkey AS INTEGER) AS cluster FROM region"
    place = [f"CAST({mix_sql('1000+cluster', 3 + a)} % {SIDE} + {' + '.join(f'{mix_sql("node", 11 + 4 * a + j)} % {u}' for j in range(4))} - {2 * u} AS BIGINT)" for a in (0, 1)]
    centre = [f"CAST({mix_sql('1000+cluster', 3 + a)} % {SIDE} AS BIGINT)" for a in (0, 1)]
    return f"SELECT node, {place[0]} AS x, {place[1]} AS y, kind, cluster FROM ({base}) UNION ALL SELECT CAST(cluster AS BIGINT)*10+4, {centre[0]}, {centre[1]}, 'hub', cluster FROM ({hubs})"


def radius_of(n: int, alpha: float | None = None, target_degree: float | None = None) -> int:
    """Join radius for n nodes in the square: alpha * side / sqrt(n), or the one that gives a mean degree."""
    if target_degree is not None:
        return int(SIDE * (target_degree / (3.141592653589793 * n)) ** 0.5)
    return int(alpha * SIDE / n**0.5)


def radius_edges(nodes: DataFrame, r: int) -> DataFrame:
    """Both arcs of all pairs nearer than r: the theta join as an equi-join on grid cells and an exact filter.

    Every node goes to its own cell as a target and to its nine cells as a seeker, so a row meets only rows near it.
    """
    a = nodes.select(F.col("node").alias("src"), F.col("x").alias("ax"), F.col("y").alias("ay"), cell(F.col("x"), r).alias("cx"), cell(F.col("y"), r).alias("cy"))
    near = F.array(*[F.lit(i) for i in (-1, 0, 1)])
    b = nodes.select(F.col("node").alias("dst"), F.col("x").alias("bx"), F.col("y").alias("by"), cell(F.col("x"), r).alias("ox"), cell(F.col("y"), r).alias("oy"))
    b = b.withColumn("i", F.explode(near)).withColumn("j", F.explode(near)).select("dst", "bx", "by", (F.col("ox") + F.col("i")).alias("cx"), (F.col("oy") + F.col("j")).alias("cy"))
    d2 = sqdist(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by"))
    both = a.join(b, ["cx", "cy"]).where((F.col("src") != F.col("dst")) & (d2 < r * r))
    return both.select("src", "dst", F.greatest(F.lit(1).cast("long"), F.floor(F.sqrt(d2.cast("double"))).cast("long")).alias("w"))


def radius_sql(nodes: str, r: int) -> str:
    d2 = "((a.x-b.x)*(a.x-b.x)+(a.y-b.y)*(a.y-b.y))"
    return f"SELECT a.node AS src, b.node AS dst, greatest(CAST(1 AS BIGINT), CAST(floor(sqrt(CAST({d2} AS DOUBLE))) AS BIGINT)) AS w FROM ({nodes}) a JOIN ({nodes}) b ON a.node <> b.node AND abs(a.x-b.x) < {r} AND abs(a.y-b.y) < {r} AND {d2} < {r}*{r}"


def clique(hubs: DataFrame) -> DataFrame:
    """Arcs between all pairs of hubs (25 at most, so a nested loop is right)."""
    a = hubs.select(F.col("node").alias("src"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    b = hubs.select(F.col("node").alias("dst"), F.col("x").alias("bx"), F.col("y").alias("by"))
    d2 = sqdist(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by"))
    return a.join(F.broadcast(b), F.col("src") != F.col("dst")).select("src", "dst", F.greatest(F.lit(1).cast("long"), F.floor(F.sqrt(d2.cast("double"))).cast("long")).alias("w"))


def plane_edges(spark: SparkSession, sf_dir: str, alpha: float = 2.0, target_degree: float | None = None) -> DataFrame:
    nodes = plane_nodes(spark, sf_dir)
    return radius_edges(nodes, radius_of(nodes.count(), alpha, target_degree))


def cluster_edges(spark: SparkSession, sf_dir: str, clusters: int = 25, alpha: float = 2.0, sigma_scale: float = 1.0) -> DataFrame:
    nodes = cluster_nodes(spark, sf_dir, clusters, sigma_scale)
    near = radius_edges(nodes, radius_of(nodes.count(), alpha))
    return near.unionByName(clique(nodes.where("kind = 'hub'"))).groupBy("src", "dst").agg(F.min("w").alias("w"))


def commerce_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer-part and part-supplier arcs of first order lines; weight: the least quantity."""
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity"]).where("l_linenumber = 1")
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    both = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    w = F.greatest(F.lit(1).cast("long"), F.floor("l_quantity").cast("long")).alias("w")
    part = (F.col("l_partkey") * 10 + 3).alias("dst")
    arcs = both.select((F.col("o_custkey") * 10 + 1).alias("src"), part, w).unionByName(both.select((F.col("l_suppkey") * 10 + 2).alias("src"), part, w))
    return to_undirected(arcs)


COMMERCE_SQL = """WITH b AS (
  SELECT o_custkey*10+1 AS c, l_partkey*10+3 AS p, l_suppkey*10+2 AS s, greatest(CAST(1 AS BIGINT), CAST(floor(l_quantity) AS BIGINT)) AS w
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_linenumber = 1
), a AS (SELECT c AS u, p AS v, w FROM b UNION ALL SELECT s, p, w FROM b)
SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst, min(w) AS w FROM (SELECT u AS src, v AS dst, w FROM a UNION ALL SELECT v, u, w FROM a) GROUP BY 1, 2"""


def knn_arcs(vectors: DataFrame, q: int = 6, cells: int = 0) -> DataFrame:
    """Directed arcs to the q nearest vectors.

    With cells = 0 every vector meets every other, block by block of rows (small tables); with cells > 0 a vector meets only
    those that share the cell of one of its `cells` largest coordinates by size and sign, which is how large tables are joined.
    """
    v = vectors.select("vec_id", F.transform("embedding", lambda e: F.round(e.cast("double") * 1000).cast("long")).alias("z")).where("z is not null")
    size = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0).cast("long"), lambda s, d: s + d)
    left, right = v.select(F.col("vec_id").alias("src"), F.col("z").alias("za")), v.select(F.col("vec_id").alias("dst"), F.col("z").alias("zb"))
    if cells:
        key = lambda z: F.slice(F.transform(F.array_sort(F.transform(z, lambda e, i: F.struct((-F.abs(e)).alias("s"), i.alias("i"), F.signum(e).alias("g")))), lambda t: t["i"] * 3 + t["g"]), 1, cells)
        left, right = left.withColumn("c", F.explode(key(F.col("za")))), right.withColumn("c", F.explode(key(F.col("zb"))))
        both = left.join(right, "c").where("src <> dst").dropDuplicates(["src", "dst"])
    else:
        blocks = 16
        left = left.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
        right = right.withColumn("b", F.pmod(F.col("dst"), F.lit(blocks)).cast("int"))
        both = left.join(right, "b").where("src <> dst")
    both = both.withColumn("d2", size(F.col("za"), F.col("zb")))
    rank = F.row_number().over(Window.partitionBy("src").orderBy("d2", "dst"))
    return both.withColumn("r", rank).where(F.col("r") <= q).select("src", "dst", F.greatest(F.lit(1).cast("long"), F.floor(F.sqrt(F.col("d2").cast("double"))).cast("long")).alias("w"))


VECTORS_SQL = """WITH v AS (SELECT vec_id, list_transform(embedding, lambda e: CAST(round(CAST(e AS DOUBLE)*1000) AS BIGINT)) AS z FROM embeddings),
p AS (SELECT a.vec_id AS src, b.vec_id AS dst, CAST(list_sum(list_transform(range(1, len(a.z)+1), lambda i: (a.z[i]-b.z[i])*(a.z[i]-b.z[i]))) AS BIGINT) AS d2 FROM v a JOIN v b ON a.vec_id <> b.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY src ORDER BY d2, dst) AS r FROM p)
SELECT src, dst, greatest(CAST(1 AS BIGINT), CAST(floor(sqrt(CAST(d2 AS DOUBLE))) AS BIGINT)) AS w FROM r WHERE r <= 6"""


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host to first path part of the page table: a small skewed network for component tests (both arcs, weight 1)."""
    url = load(spark, sf_dir, "pages", ["url"])
    host = F.xxhash64(F.parse_url("url", F.lit("HOST")))
    path = F.xxhash64(F.concat(F.lit("p"), F.split_part(F.parse_url("url", F.lit("PATH")), F.lit("/"), F.lit(2))))
    return to_undirected(url.select(host.alias("src"), path.alias("dst"), F.lit(1).cast("long").alias("w")).where("src is not null and dst is not null"))
