"""Benchmark decontamination by spaced-seed hashing.

Words are runs of ASCII letters and digits and of bytes above 0x7F, lower-cased.  A seed mask names which of its consecutive word positions
count; the words it ignores may differ.  Every mask's hashes of all benchmark items are joined with those of every place in every document; each hit
names an item and a shift.  The overlap at that shift is compared word by word, and of all its runs of which at least 0.8
agrees, the one with the most matching words is a leak if it has MATCHES of them, or as many as 0.8 of the item's if that is fewer.
Every item copied with one changed word is found; with more changes, those in which some mask still falls on unchanged words.

Texts and items go by a 128-bit digest, so copies are compared once.  The documents are read in place and never shuffled or collected:
a first pass sends the places whose hashes pass a Bloom filter of FILTER_BITS bits over the benchmark's seeds (a fixed size, whatever the
benchmark's), which are joined with the seeds; a second pass sends the hashed words, in segments, of the texts with such places only.  Each overlap is
compared segment by segment and its marks put together again, so neither a long text nor a much-quoted item is gathered in one task.
Joins have sides of unknown size; Spark broadcasts one only if its table is below the session's threshold.

Edge cases: null or empty texts match nothing; items of fewer than LEAST words are too short to tell a leak from ordinary wording
and match nothing; rows with a null doc_id are reported with null; repeated rows are reported each; extra columns are
ignored (pipeline: kept); an empty table, or an empty benchmark, gives an empty report.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netfacility.llm.common import LOWER, U64, chunks, discard, materialize, mix, multipliers, text_buffer, window_owner, word_hashes, word_spans

MASKS = ("111111", "1110111", "11011011", "110100100111", "1010010001000101001")
MATCHES = 16
LEAST = 8
MISMATCH = 4  # matches that make up for one mismatch: a run agrees by 0.8 if its matches outweigh its mismatches so
SEGMENT = 512  # words
FILTER_BITS = 1 << 25  # 4 MB
FILTER_SHIFTS = (0, 20, 39)  # bits of a hash that name its places in the filter
NOT_WORD = np.ones(256, bool)
NOT_WORD[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = False


def seed_hashes(words: np.ndarray, first: np.ndarray, mask: str, which: int) -> np.ndarray:
    """Hash of the mask's words at each starting word."""
    places = [i for i, c in enumerate(mask) if c == "1"]
    m = multipliers(len(places), which % 2)
    h = np.full(len(first), U64(which + 1))
    for place, factor in zip(places, m, strict=True):
        h += words[first + place] * factor
    return mix(h)


def best_run(same: np.ndarray) -> tuple[int, int, int]:
    """(start, end, matches) of the run with the most matches among those of which at least 0.8 agrees; the shortest, then first, of equals."""
    total = np.concatenate([[0], np.cumsum(np.where(same, 1, -MISMATCH))])
    count = np.concatenate([[0], np.cumsum(same)])
    ahead = np.maximum.accumulate(total[::-1])  # the highest total from a place on, last place first
    end = len(same) - np.searchsorted(ahead, total)  # the last place whose total is not below that of the start
    match = count[end] - count
    most = int(match.max())
    start = np.flatnonzero(match == most)
    if not most:
        return 0, 0, 0
    end = np.searchsorted(count, count[start] + most)
    k = int(np.argmin(end - start))
    return int(start[k]), int(end[k]), most


def _hashed_words(column):
    """(first row, hashes of the words, words before each row) of runs of rows of a text column."""
    buf, off = text_buffer(column)
    for lo, _, part, o in chunks(buf, off):
        s, e, b = word_spans(part, o, NOT_WORD)
        yield lo, word_hashes(LOWER[part], s, e), b


def _item_rows(batches):
    """Every item of LEAST words or more: its hashed words and its seeds, in rows of their own kind."""
    for batch in batches:
        names = batch.column("item")
        for lo, words, b in _hashed_words(batch.column("text")):
            usable = np.flatnonzero(np.diff(b) >= LEAST)
            whole = [words[b[i] : b[i + 1]].tobytes() for i in usable]
            yield _record(names.take(pa.array(usable + lo)), np.zeros(len(usable)), np.zeros(len(usable)), np.diff(b)[usable], pa.array(whole, pa.binary()))
            for which, mask in enumerate(MASKS):
                first, own = window_owner(b, len(mask), len(words))
                first, own = first[np.isin(own, usable)], own[np.isin(own, usable)]
                h = seed_hashes(words, first, mask, which)
                yield _record(names.take(pa.array(own + lo)), h.view(np.int64), first - b[own], np.diff(b)[own], pa.nulls(len(own), pa.binary()))


ITEM_DDL = "item binary, hash long, place int, n int, words binary"


def _record(names, hashes, places, sizes, words) -> pa.RecordBatch:
    return pa.record_batch([names, pa.array(hashes.astype(np.int64)), pa.array(places.astype(np.int32)), pa.array(sizes.astype(np.int32)), words], names=["item", "hash", "place", "n", "words"])


class SeedFilter:
    """A Bloom filter of fixed size over the seeds' hashes."""

    def __init__(self, seeds: DataFrame):
        places = F.explode(F.array(*[F.shiftrightunsigned("hash", k).bitwiseAND(F.lit(FILTER_BITS - 1)) for k in FILTER_SHIFTS]))
        bits = seeds.select(places.alias("p")).groupBy(F.shiftright("p", 6).alias("at")).agg(F.expr("bit_or(shiftleft(1L, cast(p & 63 as int)))").alias("bits")).toArrow()
        table = np.zeros(FILTER_BITS // 64, U64)  # at most as many rows reach the driver, for any benchmark
        table[np.asarray(bits["at"])] = np.asarray(bits["bits"]).astype(np.int64).view(U64)
        self.shared = seeds.sparkSession.sparkContext.broadcast(table)

    def passing(self, hashes: np.ndarray) -> np.ndarray:
        table, at = self.shared.value, np.arange(len(hashes))
        for k in FILTER_SHIFTS:
            p = (hashes[at] >> U64(k)) & U64(FILTER_BITS - 1)
            at = at[(table[(p >> U64(6)).astype(np.int64)] >> (p & U64(63))) & U64(1) > 0]
        return at


def _hits(seeds: SeedFilter, words: np.ndarray, b: np.ndarray):
    """(hashes, first words, texts) of the places whose hash may be a seed's."""
    for which, mask in enumerate(MASKS):
        first, text = window_owner(b, len(mask), len(words))
        h = seed_hashes(words, first, mask, which)
        at = seeds.passing(h)
        yield h[at], first[at], text[at]


def _hit_rows(seeds: SeedFilter):
    def run(batches):
        for batch in batches:
            for lo, words, b in _hashed_words(batch.column("text")):
                for h, first, text in _hits(seeds, words, b):
                    yield pa.record_batch([batch.column("doc").take(pa.array(text + lo)), pa.array(h.view(np.int64)), pa.array((first - b[text]).astype(np.int32)), pa.array(np.diff(b)[text].astype(np.int32))], names=["doc", "hash", "at", "size"])

    return run


def _segment_rows(seeds: SeedFilter):
    def run(batches):
        for batch in batches:
            for lo, words, b in _hashed_words(batch.column("text")):
                for t in np.unique(np.concatenate([text for _, _, text in _hits(seeds, words, b)])).tolist():
                    own = words[b[t] : b[t + 1]]
                    parts = [own[k : k + SEGMENT].tobytes() for k in range(0, len(own), SEGMENT)]
                    yield pa.record_batch([pa.array([batch.column("doc")[t + lo].as_py()] * len(parts), pa.binary()), pa.array(range(len(parts)), pa.int32()), pa.array(parts, pa.binary())], names=["doc", "segment", "own"])

    return run


def _marks(batches):
    """The agreement of item and text within a segment: '1' and '0', word by word of the overlap."""
    for batch in batches:
        rows = [batch.column(c).to_pylist() for c in ("shift", "segment", "own", "words")]
        marks = []
        for shift, segment, own, item in zip(*rows, strict=True):
            own, item, start = np.frombuffer(own, U64), np.frombuffer(item, U64), segment * SEGMENT - shift
            lo, hi = max(0, start), min(len(item), start + len(own))
            marks.append(((own[lo - start : hi - start] == item[lo:hi]).astype(np.uint8) + 48).tobytes().decode())
        yield pa.record_batch([*[batch.column(c) for c in ("doc", "item", "shift", "n", "segment")], pa.array(marks, pa.string())], names=["doc", "item", "shift", "n", "segment", "marks"])


def _best_runs(batches):
    for batch in batches:
        rows = []
        for shift, marks in zip(batch.column("shift").to_pylist(), batch.column("marks").to_pylist(), strict=True):
            start, end, match = best_run(np.frombuffer(marks.encode(), np.uint8) == 49)
            lo = max(0, -shift)
            rows.append((end - start, match, start + lo + shift, start + lo))
        rows = np.array(rows, np.int64).reshape(-1, 4)
        yield pa.record_batch([*[batch.column(c) for c in ("doc", "item", "shift", "need")], *[pa.array(rows[:, c]) for c in range(4)]], names=["doc", "item", "shift", "need", "n_words", "n_match", "doc_word", "item_word"])


def _digested(rows: DataFrame, name: str) -> DataFrame:
    return rows.where("text is not null").select(F.unhex(F.md5(F.col("text").cast("string"))).alias(name), F.col("text").cast("string").alias("text"))


def text_leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc, item (digests), n_words, n_match, doc_word, item_word: the best overlap of every leaked item in every distinct text; a table."""
    items = _digested(benchmark, "item").groupBy("item").agg(F.first("text").alias("text"))
    items = materialize(items.mapInArrow(_item_rows, ITEM_DDL), "leak-seeds")
    seeds = items.where("words is null").select("item", "hash", "place", "n")
    whole = items.where("words is not null").select("item", "words")
    found = SeedFilter(seeds)
    texts = _digested(docs, "doc")
    hits = texts.mapInArrow(_hit_rows(found), "doc binary, hash long, at int, size int")
    overlaps = hits.join(seeds, "hash").select("doc", "item", (F.col("at") - F.col("place")).alias("shift"), "n", "size").distinct()
    last = F.least("size", F.col("shift") + F.col("n")) - 1
    split = F.sequence(F.expr(f"cast(greatest(0, shift) div {SEGMENT} as int)"), F.floor(last / SEGMENT).cast("int"))
    segments = texts.mapInArrow(_segment_rows(found), "doc binary, segment int, own binary").groupBy("doc", "segment").agg(F.first("own").alias("own"))
    pairs = overlaps.withColumn("segment", F.explode(split)).join(segments, ["doc", "segment"]).join(whole, "item")
    marks = pairs.select("doc", "item", "shift", "n", "segment", "own", "words").mapInArrow(_marks, "doc binary, item binary, shift int, n int, segment int, marks string")
    need = F.least(F.lit(MATCHES), F.ceil(F.col("n") * 4 / 5)).cast("long")
    one = marks.groupBy("doc", "item", "shift").agg(F.sum(F.length("marks") - F.length(F.translate("marks", "1", ""))).alias("match"), F.max("n").alias("n"), F.array_sort(F.collect_list(F.struct("segment", "marks"))).alias("parts"))  # parts: of one overlap, at most the item's words
    one = one.withColumn("need", need).where("match >= need").select("doc", "item", "shift", "need", F.array_join("parts.marks", "").alias("marks"))
    runs = one.mapInArrow(_best_runs, "doc binary, item binary, shift int, need long, n_words long, n_match long, doc_word long, item_word long").where("n_match >= need")
    kept = ["n_words", "n_match", "doc_word", "item_word"]
    best = runs.groupBy("doc", "item").agg(F.max_by(F.struct(*kept), F.struct("n_match", -F.col("shift"))).alias("b"))
    out = materialize(best.select("doc", "item", *[f"b.{c}" for c in kept]), "leaks")
    found.shared.unpersist()
    discard(items)
    return out


def find_leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, n_words, n_match, doc_word, item_word: the best overlap of every leaked item in every document."""
    leaks = text_leaks(docs, benchmark)
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.unhex(F.md5(F.col("text").cast("string"))).alias("doc"))
    items = benchmark.select(F.coalesce(F.col("item_id").cast("long"), F.lit(-1)).alias("item_id"), F.unhex(F.md5(F.col("text").cast("string"))).alias("item"))
    return ids.join(leaks, "doc").join(items, "item").select("doc_id", "item_id", "n_words", "n_match", "doc_word", "item_word")


def drop_leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of `docs` without a leak; columns as they came."""
    leaking = text_leaks(docs, benchmark).select("doc").distinct()
    return docs.join(leaking, F.unhex(F.md5(docs["text"].cast("string"))) == leaking["doc"], "left_anti")


def op6_spaced_seeds(spark, sf_dir: str) -> DataFrame:
    docs, benchmark = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "benchmark"))
    return find_leaks(docs, benchmark)
