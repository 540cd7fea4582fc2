"""Secret scans by comparing character Markov models, in DataFrame functions alone.

Base spans come from three patterns (assignments of a secret's name, access keys, long hexadecimal runs), leftmost and
non-overlapping for each kind.  Java's matcher tells no positions, so the text is also split by the same pattern:
the lengths of what lies between the matches, added up with the matches' own, give every span in code
points.

The method adds spans: runs of the token alphabet of MARKOV_LEAST characters or more that hold a digit and a letter are scored by two first-order
Markov chains over the alphabet's characters, one of secrets and one of ordinary identifiers.  A run whose log-likelihood
ratio per character pair is above the threshold is a span of kind `markov`, or as many as base spans leave of it.
The chains are trained here, on labelled samples: values that a base pattern found in a bounded sample of the documents
(at most about SAMPLE_DOCS, chosen by a hash of doc_id), against the other words of these documents.  Half of the secrets'
chain is uniform, since a secret may use characters that the samples' kinds don't; the identifiers' counts start from
a small prior.  The model is two tables of 67 x 67 numbers.

Hot sources need no care: a row is scanned alone, and training counts are aggregated before the shuffle.  Long documents
with many spans neither: positions are running sums in two levels, a run meets only the blocks of base spans near it, and
masking joins slices of one array of characters.

Edge cases: null text is the empty text; base_sha256 of no spans is that of the empty string and spans is the empty string; a run
is never longer than its text; repeated rows give repeated results; extra columns are ignored (pipeline: kept); an empty
table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The patterns and least lengths of the base kinds.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
ASSIGN_LEAST, ACCESS_LEAST, HEX_LEAST = 12, 18, 16

ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_.=-"
SIDE = len(ALPHABET)
MARKOV_LEAST = 20
MARKOV_RUN = r"(?<![A-Za-z0-9+/_.=-])(?=[A-Za-z+/_.=-]*+[0-9])(?=[0-9+/_.=-]*+[A-Za-z])[A-Za-z0-9+/_.=-]{20,}"
MARKOV_THRESHOLD = 0.5
SAMPLE_DOCS = 4_000
PRIOR = 0.5
UNIFORM = 0.5


SPANS = "array<struct<s:bigint,e:bigint,kind:string>>"
BLOCK = 256


def _let(value: Column, body) -> Column:
    """body(value) with `value` computed once, however often body uses it (lambdas compute what they mention at every call)."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _none() -> Column:
    return F.array().cast(SPANS)


def _blocks(values: Column, empty: Column) -> Column:
    """An array in slices of BLOCK."""
    places = F.sequence(F.lit(0), F.floor((F.size(values) - 1) / BLOCK).cast("int"))
    return F.when(F.size(values) > 0, F.transform(places, lambda b: F.slice(values, b * BLOCK + 1, F.lit(BLOCK)))).otherwise(F.array(empty))


def _before(values: Column, step) -> Column:
    """For each of the values what `step` makes of all before it (0 for the first): block by block, then inside the blocks."""
    zero, none = F.lit(0).cast("long"), F.array().cast("array<bigint>")

    def fold(part, start):
        begin = F.struct(start.alias("at"), none.alias("all"))
        return F.aggregate(part, begin, lambda acc, v: F.struct(step(acc["at"], v).alias("at"), F.array_append(acc["all"], acc["at"]).alias("all")), lambda acc: acc["all"])

    def whole(parts):
        return _let(F.transform(parts, lambda x: F.aggregate(x, zero, step)), lambda ends: F.flatten(F.zip_with(parts, fold(ends, zero), fold)))

    return _let(values, lambda v: _let(_blocks(v, none), whole))


def _spans(text: Column, pattern: str, kind: str, lengths: Column, keep: Column | None = None) -> Column:
    """array<struct<start, end, kind>> of the matches of `pattern`, or of those whose place in `keep` is true."""
    gaps = F.transform(F.split(text, pattern, -1), lambda p: F.length(p).cast("long"))

    def found(x):
        gap, n = F.slice(x["gaps"], F.lit(1), F.size(x["n"])), x["n"]
        ends = _before(F.zip_with(gap, n, lambda g, m: g + m), lambda a, b: a + b)
        starts = F.zip_with(ends, gap, lambda a, g: a + g)
        spans = F.zip_with(starts, n, lambda at, m: F.struct(at.alias("s"), (at + m).alias("e"), F.lit(kind).alias("kind")))
        return F.filter(spans, lambda _, i: F.get(x["keep"], i)) if keep is not None else spans

    parts = [gaps.alias("gaps"), lengths.alias("n"), *([keep.alias("keep")] if keep is not None else [])]
    return _let(F.struct(*parts), found).cast(SPANS)


def _uncovered(runs: Column, base: Column, likely) -> Column:
    """The parts of accepted runs outside the base spans.

    What stands before an assignment may be the start of its key: it counts only if likely(start, end).
    """

    def rest(run, blocks):
        part = lambda s, e: F.array(F.struct(s.alias("s"), e.alias("e"), run["kind"].alias("kind")))
        close = F.flatten(F.transform(F.filter(blocks, lambda b: (run["s"] < b["e"]) & (b["s"] < run["e"])), lambda b: b["own"]))
        met = F.filter(close, lambda y: (run["s"] < y["e"]) & (y["s"] < run["e"]))
        start = F.struct(run["s"].alias("at"), _none().alias("found"))

        def step(acc, y):
            wanted = (y["s"] > acc["at"]) & ((y["kind"] != "assign") | likely(acc["at"], y["s"]))
            return F.struct(F.greatest(acc["at"], y["e"]).alias("at"), F.concat(acc["found"], F.when(wanted, part(acc["at"], y["s"])).otherwise(_none())).alias("found"))

        return F.aggregate(met, start, step, lambda acc: F.concat(acc["found"], F.when(run["e"] > acc["at"], part(acc["at"], run["e"])).otherwise(_none())))

    bounds = lambda b: F.struct(F.array_min(F.transform(b, lambda y: y["s"])).alias("s"), F.array_max(F.transform(b, lambda y: y["e"])).alias("e"), b.alias("own"))
    return _let(F.array_sort(base), lambda all_: _let(F.transform(_blocks(all_, _none()), bounds), lambda blocks: F.flatten(F.transform(runs, lambda run: rest(run, blocks)))))


def base_spans(docs: DataFrame) -> DataFrame:
    """`docs` with columns _text, _assign, _access and _hex: arrays of (s, e, kind)."""
    t = docs.withColumn("_text", F.coalesce(F.col("text").cast("string"), F.lit("")))
    text = F.col("_text")
    size = lambda a: F.transform(a, lambda m: F.length(m).cast("long"))
    t = t.withColumn("_v", F.when(text.rlike(ASSIGN), F.transform(F.regexp_extract_all(text, F.lit(ASSIGN), 2), lambda m: F.length(m))))
    found = _spans(text, ASSIGN, "assign", size(F.regexp_extract_all(text, F.lit(ASSIGN), 0)), F.transform("_v", lambda n: n >= ASSIGN_LEAST))
    t = t.withColumn("_assign", F.when(F.exists("_v", lambda n: n >= ASSIGN_LEAST), found).otherwise(_none()))
    # runs are maximal and greedy, so a least length in the pattern finds the same spans
    for name, short, kind in (("_access", r"AKIA[A-Z0-9]{%d,}" % (ACCESS_LEAST - 4), "access"), ("_hex", r"[0-9a-f]{%d,}+" % HEX_LEAST, "hex")):
        found = _spans(text, short, kind, size(F.regexp_extract_all(text, F.lit(short), 0)))
        t = t.withColumn(name, F.when(text.rlike(short), found).otherwise(_none()))
    return t.drop("_v")


def _pairs(text: Column) -> Column:
    """Index of each adjacent pair of characters in the 67 x 67 table; characters outside the alphabet give none in it."""
    codes = F.transform(F.split(text, ""), lambda c: (F.instr(F.lit(ALPHABET), c) - 1).cast("int"))
    return _let(codes, lambda c: F.zip_with(F.slice(c, F.lit(1), F.greatest(F.size(c) - 1, F.lit(0))), F.slice(c, F.lit(2), F.greatest(F.size(c) - 1, F.lit(0))), lambda a, b: a * SIDE + b))


def train(docs: DataFrame, sample_docs: int = SAMPLE_DOCS, prior: float = PRIOR) -> list[float]:
    """Log-ratio of the two chains for every pair of characters (SIDE * SIDE doubles)."""
    n = docs.count()
    share = min(1.0, sample_docs / max(n, 1))
    chosen = docs.where(F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(1_000_000)) < int(share * 1_000_000)) if share < 1 else docs
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    long_hex, long_access = r"([0-9a-f]{%d,}+)" % HEX_LEAST, r"(AKIA[A-Z0-9]{%d,})" % (ACCESS_LEAST - 4)
    secret = F.filter(F.regexp_extract_all(text, F.lit(ASSIGN), 2), lambda v: F.length(v) >= ASSIGN_LEAST)
    secret = F.concat(secret, F.regexp_extract_all(text, F.lit(long_hex), 1), F.regexp_extract_all(text, F.lit(long_access), 1))
    bare = F.regexp_replace(F.regexp_replace(F.regexp_replace(text, ASSIGN, " "), long_hex, " "), long_access, " ")
    plain = F.filter(F.regexp_extract_all(bare, F.lit(r"([A-Za-z0-9+/_.=-]{4,})"), 1), lambda v: F.lit(True))
    kinds = chosen.select(F.explode(F.array(F.struct(F.lit(1).alias("k"), secret.alias("v")), F.struct(F.lit(0).alias("k"), plain.alias("v")))).alias("x"))
    words = kinds.select("x.k", F.explode("x.v").alias("v")).groupBy("k", "v").agg(F.count(F.lit(1)).alias("n"))
    pairs = words.select("k", "n", F.explode(_pairs(F.col("v"))).alias("pair")).groupBy("k", "pair").agg(F.sum("n").alias("n"))
    counts = [[prior] * (SIDE * SIDE) for _ in range(2)]  # identifiers, secrets
    for row in pairs.where(f"pair between 0 and {SIDE * SIDE - 1}").collect():  # 2 * 67 * 67 rows at most
        counts[row["k"]][row["pair"]] += row["n"]
    ratio = []
    for a in range(SIDE):
        own = [c[a * SIDE : (a + 1) * SIDE] for c in counts]
        totals = [sum(x) for x in own]
        secret_share = [(1 - UNIFORM) * own[1][b] / totals[1] + UNIFORM / SIDE for b in range(SIDE)]
        ratio += [math.log(secret_share[b]) - math.log(own[0][b] / totals[0]) for b in range(SIDE)]
    return ratio


def scan(docs: DataFrame, ratio: list[float], threshold: float = MARKOV_THRESHOLD) -> DataFrame:
    """base_spans plus _markov (spans that the chains add)."""
    t = base_spans(docs)
    text = F.col("_text")
    table = F.array(*[F.lit(float(x)) for x in ratio])
    runs = F.regexp_extract_all(text, F.lit(MARKOV_RUN), 0)
    score = lambda m: F.aggregate(_pairs(m), F.lit(0.0), lambda acc, p: acc + F.coalesce(F.get(table, p), F.lit(0.0))) / F.greatest(F.length(m) - 1, F.lit(1))
    t = t.withColumn("_runs", F.when(text.rlike(MARKOV_RUN), runs))
    t = t.withColumn("_ok", F.transform("_runs", lambda m: score(m) > threshold))
    found = _spans(text, MARKOV_RUN, "markov", F.transform("_runs", lambda m: F.length(m).cast("long")), F.col("_ok"))
    base = F.concat("_assign", "_access", "_hex")
    free = _uncovered(found, base, lambda s, e: score(F.substring(text, (s + 1).cast("int"), (e - s).cast("int"))) > threshold)
    return t.withColumn("_markov", F.when(F.exists("_ok", lambda x: x), free).otherwise(_none())).drop("_runs", "_ok")


def _listed(spans: Column) -> Column:
    """kind:start:end by start, then kind in the order listed, joined by commas."""
    rank = {"assign": 0, "access": 1, "hex": 2, "markov": 3}
    order = lambda k: F.when(k == "assign", 0).when(k == "access", 1).when(k == "hex", 2).otherwise(rank["markov"])
    keyed = F.array_sort(F.transform(spans, lambda x: F.struct(x["s"].alias("s"), order(x["kind"]).alias("r"), x["e"].alias("e"), x["kind"].alias("kind"))))
    return F.array_join(F.transform(keyed, lambda x: F.concat_ws(":", x["kind"], x["s"].cast("string"), x["e"].cast("string"))), ",")


def find_secrets(docs: DataFrame, sample_docs: int = SAMPLE_DOCS, threshold: float = MARKOV_THRESHOLD) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans (and n_markov) of every document."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    t = scan(texts, train(texts, sample_docs), threshold)
    base = F.concat("_assign", "_access", "_hex")
    return t.select(
        "doc_id",
        *[F.size(f"_{k}").cast("long").alias(f"n_{k}") for k in ("assign", "access", "hex")],
        F.sha2(_listed(base).cast("binary"), 256).alias("base_sha256"),
        _listed(F.concat(base, F.col("_markov"))).alias("spans"),
        F.size("_markov").cast("long").alias("n_markov"),
    )


def mask_secrets(docs: DataFrame, sample_docs: int = SAMPLE_DOCS, threshold: float = MARKOV_THRESHOLD, mark: str = "[SECRET]") -> DataFrame:
    """`docs` with every found span replaced by a mark; columns as they came (n_chars follows the text, where there is one)."""
    columns = docs.columns
    t = scan(docs, train(docs.select("doc_id", "text"), sample_docs), threshold)
    spans = F.array_sort(F.concat("_assign", "_access", "_hex", "_markov"))

    def masked(x):
        piece = lambda s, e: F.array_join(F.slice(x["chars"], (s + 1).cast("int"), (e - s).cast("int")), "")
        upto = _before(F.transform(x["spans"], lambda y: y["e"]), lambda a, b: F.greatest(a, b))  # where the spans before end
        parts = F.zip_with(x["spans"], upto, lambda y, at: F.when(y["s"] >= at, F.concat(piece(at, y["s"]), F.lit(mark))).otherwise(F.lit("")))
        last = F.array_max(F.transform(x["spans"], lambda y: y["e"]))
        return F.concat(F.array_join(parts, ""), piece(last, F.greatest(F.size(x["chars"]).cast("long"), last)))

    clean = F.when(F.size(spans) > 0, _let(F.struct(spans.alias("spans"), F.split(F.col("_text"), "").alias("chars")), masked)).otherwise(docs["text"])
    t = t.withColumn("_clean", clean)
    own = {"text": F.col("_clean"), "n_chars": F.when(F.size(spans) > 0, F.length("_clean").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")) if "n_chars" in columns else None}
    return t.select(*[own[c].alias(c) if own.get(c) is not None else F.col(c) for c in columns])


def op4_secret_markov(spark, sf_dir: str) -> DataFrame:
    return find_secrets(spark.read.parquet(f"{sf_dir}/documents.parquet"))
