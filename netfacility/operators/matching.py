"""Distributed assignment by auction rounds, its certificate, and the pruning test on duals."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netfacility.plans.runtime import cut


def assign(pairs: DataFrame, demand: DataFrame, caps: DataFrame, max_rounds: int = 400, patience: int = 40) -> tuple[DataFrame, DataFrame]:
    """Least-cost matching of customers (cust, d) to candidates (fac, cap) over pairs (cust, fac, dist): (match, prices).

    Every customer short of its demand bids for its best pairs not held, one unit above the value of its next alternative; a candidate
    keeps its cap best bids, and its price is the lowest of them once it is full (0 before).  Costs are scaled by the
    total demand plus one, so that a last increment of one unit leaves the unscaled optimum exact.  A price war that
    outlasts `patience` rounds is fought anew with large increments, each phase from the prices of the one before; then
    candidates with room give their surplus price back (_give).  As many units as can be are matched: going without costs more than
    any chain of moves.  Customers whose pairs are too few stay short: the caller reveals more (see open_customers).
    A phase of more than max_rounds rounds raises.
    """
    total = int(demand.agg(F.coalesce(F.sum("d"), F.lit(0))).first()[0])
    scale = total + 1
    pairs = cut(pairs.select("cust", "fac", "dist", (F.col("dist") * scale).alias("cost")), "pairs")
    worst, n_fac = pairs.agg(F.coalesce(F.max("cost"), F.lit(0)), F.countDistinct("fac")).first()
    outside = int(worst) * (min(total, int(n_fac)) + 1) + scale
    if outside >= 1 << 61:
        raise OverflowError("costs times demand exceed the auction's integers")
    free = cut(caps.select("fac", "cap", F.lit(0).cast("long").alias("price")), "prices")
    held, prices, settled = _bid(pairs, demand, free, 1, outside, min(patience, max_rounds))
    if not settled:
        prices, step = free, max(1, outside // 8)
        while True:
            held, prices, settled = _bid(pairs, demand, prices, step, outside, max_rounds)
            if not settled:
                raise RuntimeError("auction did not settle")
            held, prices = _give(pairs, demand, held, prices, step, outside, max_rounds)
            if step == 1:
                break
            step = max(1, step // 16)
    match = held.join(pairs, ["cust", "fac"]).select("cust", "fac", "dist")
    return match, prices.withColumn("scale", F.lit(scale))


def _bid(pairs: DataFrame, demand: DataFrame, start: DataFrame, step: int, outside: int, rounds: int) -> tuple[DataFrame, DataFrame, bool]:
    """Auction from the prices of start (fac, cap, price) until no bid is left: (held, prices, whether none is left)."""
    held = cut(pairs.select("cust", "fac", F.lit(0).cast("long").alias("bid")).limit(0), "held")
    prices = start
    for _ in range(rounds):
        have = held.groupBy("cust").agg(F.count(F.lit(1)).alias("n"))
        short = demand.join(have, "cust", "left").select("cust", (F.col("d") - F.coalesce("n", F.lit(0))).alias("want")).where("want > 0")
        open_ = pairs.join(short, "cust").join(held.select("cust", "fac"), ["cust", "fac"], "left_anti")
        priced = open_.join(prices.where("cap > 0"), "fac").withColumn("value", -(F.col("cost") + F.col("price")))
        w = Window.partitionBy("cust").orderBy(F.desc("value"), "fac")
        ranked = priced.withColumn("r", F.row_number().over(w)).where(F.col("r") <= F.col("want") + 1)
        next_ = F.max(F.when(F.col("r") == F.col("want") + 1, F.col("value"))).over(Window.partitionBy("cust"))
        bids = ranked.withColumn("next", F.greatest(next_, F.lit(-outside))).where(F.col("r") <= F.col("want"))
        bids = bids.where(F.col("value") >= -outside).select("cust", "fac", (F.col("price") + F.col("value") - F.col("next") + step).alias("bid"))
        bids = cut(bids, "bids")
        if bids.isEmpty():
            return held, prices, True
        every = held.unionByName(bids).join(prices.select("fac", "cap"), "fac")
        keep = F.row_number().over(Window.partitionBy("fac").orderBy(F.desc("bid"), "cust"))
        held = cut(every.withColumn("k", keep).where(F.col("k") <= F.col("cap")).select("cust", "fac", "bid"), "held")
        full = held.groupBy("fac").agg(F.count(F.lit(1)).alias("n"), F.min("bid").alias("low"))
        prices = cut(start.join(full, "fac", "left").select("fac", "cap", F.when(F.col("n") >= F.col("cap"), F.col("low")).otherwise(F.col("price")).alias("price")), "prices")
    return held, prices, False


def _give(pairs: DataFrame, demand: DataFrame, held: DataFrame, prices: DataFrame, step: int, outside: int, rounds: int) -> tuple[DataFrame, DataFrame]:
    """Lower the prices of candidates with room until they are full or free: (held, prices).

    A candidate with room falls to `step` below what the first customer beyond its room would pay, and asks those before it to
    leave their worst pair; each takes its best offer.  Customers gain at least `step` a move, so the moves end.
    """
    for _ in range(rounds):
        taken = held.groupBy("fac").agg(F.count(F.lit(1)).alias("n"))
        room = prices.join(taken, "fac", "left").select("fac", "price", (F.col("cap") - F.coalesce("n", F.lit(0))).alias("room")).where("room > 0")
        net = held.join(pairs, ["cust", "fac"]).join(prices, "fac").select("cust", F.struct((F.col("cost") + F.col("price")).alias("net"), "fac").alias("p"))
        have = net.groupBy("cust").agg(F.count(F.lit(1)).alias("n"), F.max("p").alias("worst"))
        full = F.coalesce("n", F.lit(0)) >= F.col("d")
        level = demand.where("d > 0").join(have, "cust", "left").select("cust", F.when(full, F.col("worst.net")).otherwise(outside).alias("level"), F.when(full, F.col("worst.fac")).alias("leaves"))
        asks = pairs.join(room, "fac").join(held.select("cust", "fac"), ["cust", "fac"], "left_anti").join(level, "cust")
        asks = asks.select("cust", "fac", "price", "room", "leaves", (F.col("level") - F.col("cost")).alias("pays"))
        asks = asks.withColumn("r", F.row_number().over(Window.partitionBy("fac").orderBy(F.desc("pays"), "cust"))).where(F.col("r") <= F.col("room") + 1)
        beyond = F.max(F.when(F.col("r") == F.col("room") + 1, F.col("pays"))).over(Window.partitionBy("fac"))
        asks = cut(asks.withColumn("now", F.least("price", F.greatest(beyond - step, F.lit(0)))), "asks")
        offers = asks.where((F.col("r") <= F.col("room")) & (F.col("pays") >= F.col("now") + step))
        best = F.row_number().over(Window.partitionBy("cust").orderBy(F.desc(F.col("pays") - F.col("now")), "fac"))
        moves = cut(offers.withColumn("o", best).where("o = 1").select("cust", "fac", "leaves", F.col("now").alias("bid")), "moves")
        fallen = cut(room.join(asks.groupBy("fac").agg(F.max("now").alias("now")), "fac", "left").select("fac", F.coalesce("now", F.lit(0)).cast("long").alias("now"), "price").where("now < price").drop("price"), "fallen")
        if moves.isEmpty() and fallen.isEmpty():
            return held, prices
        stay = held.join(moves.select("cust", F.col("leaves").alias("fac")), ["cust", "fac"], "left_anti")
        held = cut(stay.unionByName(moves.select("cust", "fac", "bid")), "held")
        prices = cut(prices.join(fallen, "fac", "left").select("fac", "cap", F.coalesce("now", "price").alias("price")), "prices")
    raise RuntimeError("auction did not settle")


def certificate(match: DataFrame, pairs: DataFrame, prices: DataFrame, demand: DataFrame) -> DataFrame:
    """One row: primal, dual (scaled back, rounded up) and the gap; the match is least if the gap is below one."""
    priced = pairs.join(prices, "fac").withColumn("net", F.col("dist") * F.col("scale") + F.col("price"))
    mine = match.select("cust", "fac", F.lit(True).alias("has"))
    held = priced.join(mine, ["cust", "fac"], "left")
    worst = held.where("has").groupBy("cust").agg(F.max("net").alias("u"))
    free = held.where("has is null").join(worst, "cust").select("cust", F.greatest(F.col("u") - F.col("net"), F.lit(0)).alias("v"))
    own = held.where("has").join(worst, "cust").select("cust", F.greatest(F.col("u") - F.col("net"), F.lit(0)).alias("v"))
    extra = free.union(own).agg(F.coalesce(F.sum("v"), F.lit(0)).alias("extra"))
    first = worst.join(demand, "cust").agg(F.coalesce(F.sum(F.col("u") * F.col("d")), F.lit(0)).alias("du"))
    second = prices.agg(F.coalesce(F.sum(F.col("cap") * F.col("price")), F.lit(0)).alias("cp"), F.max("scale").alias("scale"))
    primal = match.agg(F.coalesce(F.sum("dist"), F.lit(0)).alias("primal"), F.count(F.lit(1)).alias("n"))
    row = primal.crossJoin(extra).crossJoin(first).crossJoin(second)  # one row each
    dual = F.ceil((F.col("du") - F.col("cp") - F.col("extra")) / F.col("scale")).cast("long")
    return row.select("primal", dual.alias("dual"), (F.col("primal") - dual).alias("gap"), "n")


def duals(match: DataFrame, prices: DataFrame) -> DataFrame:
    """cust, u: what a customer's dearest pair costs with its candidate's price, rounded up to a distance."""
    net = match.join(prices, "fac").withColumn("net", F.col("dist") * F.col("scale") + F.col("price"))
    return net.groupBy("cust").agg(F.max(F.expr("(net + scale - 1) div scale")).alias("u"))


def open_customers(duals: DataFrame, frontier: DataFrame) -> DataFrame:
    """Customers whose dual exceeds the bound of what they have not seen: only these need more neighbours."""
    return duals.join(frontier, "cust").where("next_dist is not null and u > next_dist").select("cust")


def unmet(demand: DataFrame, match: DataFrame) -> DataFrame:
    have = match.groupBy("cust").agg(F.count(F.lit(1)).alias("n"))
    return demand.join(have, "cust", "left").select("cust", (F.col("d") - F.coalesce("n", F.lit(0))).alias("short")).where("short > 0")


def random_priority_fill(pairs: DataFrame, demand: DataFrame, caps: DataFrame, seed: int = 7, max_rounds: int = 1000) -> DataFrame:
    """Customers in random order each take their nearest candidates with room; nobody moves: (cust, fac, dist).

    Rounds of proposals: a candidate keeps the earliest customers of the order, which equals the sequential outcome.
    """
    from netfacility.functions.portable import mix

    turn = demand.withColumn("turn", mix(F.col("cust"), seed))
    pairs = cut(pairs.join(turn, "cust").select("cust", "fac", "dist", "d", "turn"), "fill")
    refused = cut(pairs.select("cust", "fac").limit(0), "refused")
    for _ in range(max_rounds):
        near = F.row_number().over(Window.partitionBy("cust").orderBy("dist", "fac"))
        asks = pairs.join(refused, ["cust", "fac"], "left_anti").withColumn("r", near).where("r <= d")
        seat = F.row_number().over(Window.partitionBy("fac").orderBy("turn", "cust"))
        seated = cut(asks.join(caps.select("fac", "cap"), "fac").withColumn("seat", seat), "fill")
        lost = seated.where("seat > cap").select("cust", "fac")
        if lost.isEmpty():
            return seated.select("cust", "fac", "dist")
        refused = cut(refused.unionByName(lost), "refused")
    raise RuntimeError("fill did not settle")
