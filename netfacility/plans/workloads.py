"""Customer generators, capacities and the experiment workloads on the derived networks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netfacility.functions.portable import mix
from netfacility.operators import graph
from netfacility.operators.solve import Instance, Run
from netfacility.plans.runtime import cut
from netfacility.sources import networks as nw
from netfacility.sources.tables import load


# ---------------------------------------------------------------- customers
def uniform_customers(nodes: DataFrame, m: int, kinds: tuple[str, ...] = ("customer",)) -> DataFrame:
    """m nodes in random order (repeatable)."""
    return nodes.where(F.col("kind").isin(*kinds)).orderBy(mix(F.col("node"), 7), "node").limit(m).select(F.col("node").alias("cust"), "node")


def lowest_customers(nodes: DataFrame, m: int) -> DataFrame:
    return nodes.where("kind = 'customer'").orderBy("node").limit(m).select(F.col("node").alias("cust"), "node")


def population_quota(spark: SparkSession, sf_dir: str, m: int) -> DataFrame:
    """district, people, quota: m customers by population, largest remainders (25 districts)."""
    people = load(spark, sf_dir, "customer", ["c_nationkey"]).groupBy(F.col("c_nationkey").cast("int").alias("district")).agg(F.count(F.lit(1)).alias("people"))
    total = F.sum("people").over(Window.partitionBy())
    q = people.withColumn("total", total).withColumn("low", F.floor(F.col("people") * m / F.col("total")).cast("long")).withColumn("rest", F.col("people") * m % F.col("total"))
    q = q.withColumn("left", m - F.sum("low").over(Window.partitionBy())).withColumn("o", F.row_number().over(Window.orderBy(F.desc("rest"), "district")))
    return q.select("district", "people", (F.col("low") + F.when(F.col("o") <= F.col("left"), 1).otherwise(0)).alias("quota"))


POPULATION_SQL = """WITH p AS (SELECT CAST(c_nationkey AS INTEGER) AS district, count(*) AS people FROM customer GROUP BY 1),
q AS (SELECT *, sum(people) OVER () AS total FROM p),
r AS (SELECT district, people, CAST((people*{m}) // total AS BIGINT) AS low, CAST((people*{m}) % total AS BIGINT) AS rest FROM q),
s AS (SELECT *, {m} - sum(low) OVER () AS left_, row_number() OVER (ORDER BY rest DESC, district) AS o FROM r)
SELECT district, people, CAST(low + CASE WHEN o <= left_ THEN 1 ELSE 0 END AS BIGINT) AS quota FROM s"""


def population_customers(spark: SparkSession, sf_dir: str, nodes: DataFrame, m: int) -> DataFrame:
    """Customers by district: the first `quota` nodes of every district in random order."""
    home = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]).select((F.col("c_custkey") * 10 + 1).alias("node"), F.col("c_nationkey").cast("int").alias("district"))
    ranked = home.join(nodes.select("node"), "node").withColumn("r", F.row_number().over(Window.partitionBy("district").orderBy(mix(F.col("node"), 7), "node")))
    return ranked.join(F.broadcast(population_quota(spark, sf_dir, m)), "district").where("r <= quota").select(F.col("node").alias("cust"), "node")


def order_customers(spark: SparkSession, sf_dir: str, percent: int = 100) -> DataFrame:
    """One customer per order: several share a node."""
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]).where(mix(F.col("o_custkey"), 8) % 100 < percent)
    return orders.select((F.col("o_orderkey") * 10 + 5).alias("cust"), (F.col("o_custkey") * 10 + 1).alias("node"))


def occupancy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """owner (part node), occ: order lines per part."""
    return load(spark, sf_dir, "lineitem", ["l_partkey"]).groupBy((F.col("l_partkey") * 10 + 3).alias("owner")).agg(F.count(F.lit(1)).alias("occ"))


def occupancy_shares(edges: DataFrame, cells: DataFrame, occ: DataFrame, omega_percent: int = 50) -> DataFrame:
    """owner, neighbour, share: an owner's occupancy split over the bordering cells.

    Half by the neighbours' occupancy, half by area; the area towards a neighbour is the number of the cell's border nodes with an arc into it.
    Shares are integers scaled by 10^6 (floored).
    """
    a, b = cells.select(F.col("node").alias("src"), F.col("owner").alias("oa")), cells.select(F.col("node").alias("dst"), F.col("owner").alias("ob"))
    border = edges.select("src", "dst").join(a, "src").join(b, "dst").where("oa <> ob")
    area = border.groupBy(F.col("oa").alias("owner"), F.col("ob").alias("neighbour")).agg(F.countDistinct("src").alias("area"))
    o = area.join(occ, "owner").join(occ.select(F.col("owner").alias("neighbour"), F.col("occ").alias("nocc")), "neighbour")
    w = Window.partitionBy("owner")
    o = o.withColumn("socc", F.sum("nocc").over(w)).withColumn("sarea", F.sum("area").over(w))
    by_occ = F.floor(F.col("occ") * omega_percent * 10_000 * F.col("nocc") / F.col("socc")).cast("long")
    by_area = F.floor(F.col("occ") * (100 - omega_percent) * 10_000 * F.col("area") / F.col("sarea")).cast("long")
    return o.select("owner", "neighbour", (by_occ + by_area).alias("share"))


def voronoi_customers(edges: DataFrame, nodes: DataFrame, venues: DataFrame, occ: DataFrame, m: int) -> DataFrame:
    """m customer nodes sampled by cumulated mass: a cell's shares spread over its nodes."""
    cells = cut(graph.cells(edges, venues), "cells")
    mass = occupancy_shares(edges, cells, occ).groupBy("owner").agg(F.sum("share").alias("mass"))
    size = cells.groupBy("owner").agg(F.count(F.lit(1)).alias("n"))
    each = cells.join(mass, "owner").join(size, "owner").withColumn("w", F.greatest(F.floor(F.col("mass") / F.col("n")), F.lit(1)).cast("double"))
    # weighted sampling without one running sum over all nodes: keys u^(1/w), the m largest
    u = (mix(F.col("node"), 21) % 1_000_000 + 1) / F.lit(1_000_001.0)
    return each.orderBy((-F.log(u) / F.col("w")).asc(), "node").limit(m).select(F.col("node").alias("cust"), "node")


def flow_divergence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """node, hour, divergence: arrivals less departures; an event leaves its user's node and arrives k users on."""
    e = load(spark, sf_dir, "events", ["ts", "user_id", "props"])
    users = e.agg(F.max("user_id").alias("top"))
    k = F.get_json_object("props", "$.k").cast("long")
    trips = e.crossJoin(F.broadcast(users)).select("user_id", ((F.col("user_id") + 1 + k) % (F.col("top") + 1)).alias("to"), F.hour(F.col("ts").cast("timestamp")).alias("hour"))  # one row
    both = trips.select(F.col("to").alias("u"), "hour", F.lit(1).alias("d")).unionByName(trips.select(F.col("user_id").alias("u"), "hour", F.lit(-1).alias("d")))
    return both.groupBy((F.col("u") * 10 + 1).alias("node"), "hour").agg(F.sum("d").alias("divergence"))


DIVERGENCE_SQL = """WITH t AS (SELECT user_id, (user_id + 1 + CAST(json_extract_string(props, '$.k') AS BIGINT)) % ((SELECT max(user_id) FROM events) + 1) AS dest, CAST(hour(ts) AS INTEGER) AS hour FROM events)
SELECT CAST(u*10+1 AS BIGINT) AS node, hour, CAST(sum(d) AS BIGINT) AS divergence FROM (SELECT dest AS u, hour, 1 AS d FROM t UNION ALL SELECT user_id, hour, -1 FROM t) GROUP BY 1, 2"""


def flow_variance(divergence: DataFrame) -> DataFrame:
    """node, variance: 24 * sum of squares - square of the sum, over the hours of a day."""
    return divergence.groupBy("node").agg((24 * F.sum(F.col("divergence") * F.col("divergence")) - F.sum("divergence") * F.sum("divergence")).alias("variance"))


def flow_customers(spark: SparkSession, sf_dir: str, nodes: DataFrame, m: int) -> DataFrame:
    v = flow_variance(flow_divergence(spark, sf_dir)).where("variance > 0").join(nodes.select("node"), "node")
    u = (mix(F.col("node"), 22) % 1_000_000 + 1) / F.lit(1_000_001.0)
    return v.orderBy((-F.log(u) / F.col("variance")).asc(), "node").limit(m).select(F.col("node").alias("cust"), "node")


# ---------------------------------------------------------------- candidates
def candidates(nodes: DataFrame, cap: int | None, kinds: tuple[str, ...] | None = None, percent: int = 100) -> DataFrame:
    """Nodes as candidates of one capacity; cap None: 1 + mix % 10."""
    n = nodes if kinds is None else nodes.where(F.col("kind").isin(*kinds))
    if percent < 100:
        n = n.where(mix(F.col("node"), 8) % 100 < percent)
    c = F.lit(cap).cast("long") if cap is not None else (1 + mix(F.col("node"), 9) % 10).cast("long")
    return n.select(F.col("node").alias("fac"), "node", c.alias("cap"))


def part_candidates(spark: SparkSession, sf_dir: str, nodes: DataFrame, hours: bool = False) -> DataFrame:
    size = load(spark, sf_dir, "part", ["p_partkey", "p_size"])
    cap = (1 + F.col("p_size") % 24).cast("long") if hours else F.col("p_size").cast("long")
    p = size.select((F.col("p_partkey") * 10 + 3).alias("node"), cap.alias("cap"))
    return p.join(nodes.select("node"), "node").select(F.col("node").alias("fac"), "node", "cap")


def supplier_candidates(spark: SparkSession, sf_dir: str, nodes: DataFrame, cap: int | None = 20) -> DataFrame:
    s = nodes.where("kind = 'supplier'")
    if cap is not None:
        return s.select(F.col("node").alias("fac"), "node", F.lit(cap).cast("long").alias("cap"))
    lines = load(spark, sf_dir, "lineitem", ["l_suppkey"]).groupBy((F.col("l_suppkey") * 10 + 2).alias("node")).agg(F.count(F.lit(1)).alias("n"))
    return s.join(lines, "node", "left").select(F.col("node").alias("fac"), "node", (1 + F.coalesce("n", F.lit(0)) % 17).cast("long").alias("cap"))


def open_hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """node, cap: hours from a user's first to its last event hour, both included."""
    e = load(spark, sf_dir, "events", ["ts", "user_id"]).withColumn("h", F.hour(F.col("ts").cast("timestamp")))
    return e.groupBy((F.col("user_id") * 10 + 1).alias("node")).agg((F.max("h") - F.min("h") + 1).cast("long").alias("cap"))


# ---------------------------------------------------------------- networks of the workloads
def network(spark: SparkSession, sf_dir: str, name: str, alpha: float = 2.0, sigma_scale: float = 1.0, core: bool = False) -> tuple[DataFrame, DataFrame]:
    """(nodes, edges) of plane, clusters25, clusters5 or commerce; core: its largest component."""
    if name == "plane":
        nodes, edges = nw.plane_nodes(spark, sf_dir), nw.plane_edges(spark, sf_dir, alpha)
    elif name.startswith("clusters"):
        c = int(name[8:])
        nodes, edges = nw.cluster_nodes(spark, sf_dir, c, sigma_scale), nw.cluster_edges(spark, sf_dir, c, alpha, sigma_scale)
    elif name == "commerce":
        nodes, edges = nw.plane_nodes(spark, sf_dir), nw.commerce_edges(spark, sf_dir)
    else:
        raise ValueError(f"unknown network {name}")
    nodes, edges = cut(nodes, "nodes"), cut(edges, "edges")
    return graph.core(nodes, edges) if core else (nodes, edges)


def instance(nodes: DataFrame, edges: DataFrame, m: int, k: int, cap: int | None, kinds=None, percent: int = 100, customers: DataFrame | None = None, facilities: DataFrame | None = None) -> Instance:
    every = ("customer", "part", "supplier") if m > nodes.where("kind = 'customer'").count() else ("customer",)
    c = customers if customers is not None else uniform_customers(nodes, m, every)
    f = facilities if facilities is not None else candidates(nodes, cap, kinds, percent)
    return Instance(edges, cut(c, "customers"), cut(f, "facilities"), k)


ALL_METHODS = ("grow_and_cover", "greedy_fill", "curve_buckets")
WITH_EXACT = (*ALL_METHODS, "exact")


#: Places that the matching searches of one run may settle (less than a minute); a run that ends there says so in `stopped`.
MAX_WORK = 400_000


def runs_for(name: str, inst: Instance, nodes: DataFrame, methods=ALL_METHODS, **options) -> dict[str, Run]:
    rounds = {"max_rounds": options.pop("max_rounds", None), "max_work": options.pop("max_work", MAX_WORK)}
    skipped = {"skipped": options.pop("skipped")} if "skipped" in options else {}
    extra = {"curve_buckets": {"nodes": nodes}, "exact": {"time_limit": 20.0}, "grow_and_cover": rounds, "greedy_fill": rounds, "average_first": rounds}
    return {f"{name}|{m}": Run(inst, m, {"raise": False, **skipped, **extra.get(m, {}), **options.get(m, {})}) for m in methods}


def workload(spark: SparkSession, sf_dir: str, name: str, methods: tuple[str, ...] | None = None, max_rounds: int | None = None, max_work: int | None = MAX_WORK) -> dict[str, Run]:
    """Runs of one experiment; inst names are `workload:parameter=value|method`.

    A run with the option `skipped` (why) cannot be solved: the network is too small for it.

    max_rounds stops the selection loop early: the best picks so far are topped up, repaired and assigned exactly.
    max_work does so, too (see MAX_WORK); None: every run grows to its end.
    """
    out: dict[str, Run] = {}

    def add(tag, inst, nodes, m=ALL_METHODS, **options):
        out.update(runs_for(f"{name}:{tag}", inst, nodes, methods or m, max_rounds=max_rounds, max_work=max_work, **options))

    def sized(net, fraction, alpha=2.0, sigma=1.0, core=False):
        nodes, edges = network(spark, sf_dir, net, alpha, sigma, core)
        n = nodes.count()
        return nodes, edges, n, max(1, int(n * fraction))

    if name in ("W1", "W2", "W3", "W4"):
        alpha, fraction, per, cap = {"W1": (2.0, 0.1, 10, 20), "W2": (2.0, 0.2, 2, 4), "W3": (1.2, 0.1, 2, 10), "W4": (1.2, 0.1, 2, None)}[name]
        nodes, edges, n, m = sized("plane", fraction, alpha)
        add(f"n={n}", instance(nodes, edges, m, max(1, m // per), cap), nodes, (*ALL_METHODS, "influence") if name == "W1" else WITH_EXACT)
    elif name in ("W5", "W6", "W7", "W8"):
        net, fraction, per, cap, sigma, core = {"W5": ("clusters25", 0.2, 10, 20, 0.5, True), "W6": ("clusters25", 0.1, 2, 10, 1.0, False), "W7": ("clusters25", 0.1, 4, 20, 1.0, False), "W8": ("clusters5", 0.1, 10, 20, 0.5, True)}[name]
        nodes, edges, n, m = sized(net, fraction, 2.0, sigma, core)
        add(f"n={n}", instance(nodes, edges, m, max(1, m // per), cap), nodes, WITH_EXACT + (("influence",) if name == "W5" else ()))
    elif name in ("W9", "W10", "W11", "W12"):
        nodes, edges, n, _ = sized("clusters25", 0.1, 2.0, 0.5, True)
        if name == "W9":
            m = int(0.4 * n)
            for pct in (40, 60, 80, 100):
                add(f"l={pct}", instance(nodes, edges, m, m // 10, 20, percent=pct), nodes, WITH_EXACT)
        elif name == "W10":
            for pct in (5, 10, 20, 40):
                add(f"m={pct}", instance(nodes, edges, n * pct // 100, max(2, n // 50), 40), nodes, WITH_EXACT)
        elif name == "W11":
            for pct in (25, 50, 100):
                c = order_customers(spark, sf_dir, pct).join(nodes.select("node"), "node").select("cust", "node")
                m = c.count()
                add(f"m={m}", instance(nodes, edges, m, max(2, m // 10), 100, customers=c), nodes, WITH_EXACT)
        else:
            m = n // 10
            for k in (5, 10, 25, 50):
                add(f"k={k}", instance(nodes, edges, m, max(2, m * k // 100), 20), nodes, WITH_EXACT)
    elif name == "W13":
        for alpha in (1.2, 1.5, 2.0, 2.5, 3.0):
            nodes, edges, n, _ = sized("clusters5", 0.1, alpha, 0.5, True)
            m = min(250, n // 4)
            add(f"alpha={alpha}", instance(nodes, edges, m, max(m // 5, 2), 10), nodes, WITH_EXACT)
    elif name == "W14":
        nodes, edges, n, m = sized("clusters5", 0.1, 1.5, 0.5, True)
        for cap in (2, 4, 8, 16, 32):
            add(f"c={cap}", instance(nodes, edges, m, -(-m // 2), cap), nodes, WITH_EXACT)
    elif name == "W15":
        for net in ("plane", "clusters25", "clusters5", "commerce"):
            nodes, edges, n, _ = sized(net, 0.1, 2.0, 0.5, True)
            m = 512 if n > 2000 else 100
            add(net, instance(nodes, edges, m, m // 10, 20), nodes, ALL_METHODS + ("influence",))
    elif name == "W16":
        nodes, edges, n, _ = sized("clusters25", 0.1, 2.0, 0.5, True)
        for m in (128, 256, 512, 1024, 2048):
            given = {} if m <= n else {"skipped": f"{m} customers on {n} nodes"}
            add(f"m={m}", instance(nodes, edges, m, m // 10, 20), nodes, ALL_METHODS + ("influence",), **given)
    elif name in ("W17", "W18", "W19", "W20"):
        nodes, edges = network(spark, sf_dir, "plane", 2.0)
        n = nodes.count()
        m = min(1000, n // 4)
        if name in ("W17", "W18"):
            f = part_candidates(spark, sf_dir, nodes, hours=True)
            c = voronoi_customers(edges, nodes, f, occupancy(spark, sf_dir), m)
        elif name == "W19":
            m = min(200, n // 8)
            f, c = supplier_candidates(spark, sf_dir, nodes, None), population_customers(spark, sf_dir, nodes, m)
        else:
            f, c = part_candidates(spark, sf_dir, nodes), flow_customers(spark, sf_dir, nodes, m)
        c = cut(c, "customers")
        m = c.count()
        shares = (0.6,) if name == "W18" else (0.2, 0.4, 0.6) if name == "W17" else (0.3, 0.5) if name == "W19" else (0.1, 0.3)
        for share in shares:
            k = max(2, int(m * share)) if name != "W19" else max(2, int(f.count() * share * 1.4))
            add(f"k={k}", instance(nodes, edges, m, k, None, customers=c, facilities=f), nodes, ("grow_and_cover",) if name == "W18" else (*WITH_EXACT, "influence", "average_first"))
    else:
        raise ValueError(f"unknown workload {name}")
    return out


WORKLOADS = tuple(f"W{i}" for i in range(1, 21))


def quality_table(spark: SparkSession, sf_dir: str, name: str, methods: tuple[str, ...] | None = None, max_rounds: int | None = None) -> DataFrame:
    """One row a run: workload, parameter, method, objective, gaps to the main method and the curve baseline, counters, seconds, failure."""
    from netfacility.operators.solve import solve_many

    runs = workload(spark, sf_dir, name, methods, max_rounds)
    result = solve_many({x: r for x, r in runs.items() if "skipped" not in r.options})
    skipped = spark.createDataFrame([(x, r.options["skipped"]) for x, r in runs.items() if "skipped" in r.options], "inst string, reason string")
    failed = result.failed.unionByName(skipped)
    names = spark.createDataFrame([(x,) for x in runs], "inst string")
    fact = result.facts.groupBy("inst").pivot("fact", ["rounds", "pairs", "all_pairs", "final_gap", "stopped", "micros"]).agg(F.max("value"))
    table = names.join(result.objective(), "inst", "left").join(fact, "inst", "left").join(failed, "inst", "left")
    # how far each objective lies above the main method's and the curve baseline's in the same setting (share; below 0: better)
    point = Window.partitionBy(F.split_part("inst", F.lit("|"), F.lit(1)))
    method = F.split_part("inst", F.lit("|"), F.lit(2))
    # (over an objective of 0: 0 for the same, null for more, which is no share of nothing)
    for column, base in (("over_main", "grow_and_cover"), ("over_curve", "curve_buckets")):
        least = F.max(F.when(method == base, F.col("objective"))).over(point)
        table = table.withColumn(column, F.when(F.col("objective") == least, 0.0).otherwise(F.round(F.try_divide("objective", least) - 1, 6)))
    return table.select(
        F.split_part("inst", F.lit(":"), F.lit(1)).alias("workload"),
        F.split_part(F.split_part("inst", F.lit(":"), F.lit(2)), F.lit("|"), F.lit(1)).alias("parameter"),
        F.split_part("inst", F.lit("|"), F.lit(2)).alias("method"),
        "objective", "assigned", "over_main", "over_curve", "rounds", "pairs", "all_pairs", "final_gap", "stopped", (F.col("micros") / 1e6).alias("seconds"), F.col("reason").alias("failed"),
    )
