"""Shared plumbing of the corpus operators: durable tables, Arrow text buffers, vectorised word hashes.

Words are the maximal runs of bytes outside 0x20 and 0x09-0x0D (UTF-8 text, so the
separators never occur inside a character).  A null text counts as empty everywhere.
"""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64
WORD_BREAK = np.zeros(256, dtype=bool)
WORD_BREAK[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
LOWER_BYTES = bytes(LOWER.tolist())


# ---------------------------------------------------------------- durable tables
def shared_dir(spark: SparkSession) -> str:
    """The folder every executor can reach: spark.checkpoint.dir, or our own where it is unset (tests)."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        if known.isDefined():
            path = known.get()
        elif spark.sparkContext.master.startswith(("local[", "local")) and "cluster" not in spark.sparkContext.master:
            path = "file://" + tempfile.mkdtemp(prefix="corpus-checkpoint-")
            spark.sparkContext.setCheckpointDir(path)
        else:
            path = spark.conf.get("spark.sql.warehouse.dir")
    return path.rstrip("/")


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def materialize(df: DataFrame, name: str, path: str | None = None) -> DataFrame:
    """Cut lineage with a table in the shared folder (or at `path`); Spark removes the write's shuffle files as it ends."""
    spark = df.sparkSession
    path = path or f"{shared_dir(spark)}/corpus/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        if before is None:
            spark.conf.unset(CLEANUP)
        else:
            spark.conf.set(CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out.table_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables of materialize() that nothing reads any more."""
    for t in tables:
        path = getattr(t, "table_path", None)
        if path:
            spark = t.sparkSession
            place = spark._jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)


def text_size(docs: DataFrame, column: str = "text") -> tuple[int, int]:
    """(rows, bytes of text) of a table, in one aggregate."""
    row = docs.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.octet_length(column)), F.lit(0)).alias("b")).first()
    return int(row["n"]), int(row["b"])


def next_pow2(n: int) -> int:
    return 1 << max(0, int(n - 1).bit_length())


# ---------------------------------------------------------------- Arrow text
def _flat(column) -> pa.Array:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks)
    return column


def text_buffer(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of all texts on end, offsets of each text) of a string column; null: empty."""
    arr = pc.fill_null(_flat(column), "").cast(pa.large_string())
    offsets = np.frombuffer(arr.buffers()[1], dtype=np.int64)[arr.offset : arr.offset + len(arr) + 1]
    if not len(arr):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    data = arr.buffers()[2]
    flat = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return flat[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(buf: np.ndarray, offsets: np.ndarray, most: int = 1_000_000):
    """Split into runs of whole texts of about `most` bytes: (first text, last text + 1, bytes, offsets)."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + most, side="right")) - 1)
        hi = min(hi, n)
        yield lo, hi, buf[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


def word_spans(buf: np.ndarray, offsets: np.ndarray, breaks: np.ndarray = WORD_BREAK) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and the number of words before each text (length texts + 1)."""
    n = len(buf)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(offsets), np.int64)
    brk = breaks[buf]
    turn = np.flatnonzero(brk[1:] != brk[:-1]) + 1
    inner = offsets[(offsets > 0) & (offsets < n)]
    torn = np.unique(inner[~brk[inner] & ~brk[inner - 1]]) if len(inner) else inner  # a text ends and the next begins within a run
    turn = np.concatenate([[] if brk[0] else [0], turn, [] if brk[-1] else [n]]).astype(np.int64)
    if len(torn):
        turn = np.sort(np.concatenate([turn, torn, torn]))
    starts, ends = turn[::2], turn[1::2]
    return starts, ends, np.searchsorted(starts, offsets, side="left")


_RNG = np.random.default_rng(20240229)
_LOW_BYTES = np.array([(1 << 8 * k) - 1 for k in range(8)] + [2**64 - 1], np.uint64)


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    h = h ^ (h >> U64(30))
    h *= U64(0xBF58476D1CE4E5B9)
    h ^= h >> U64(27)
    h *= U64(0x94D049BB133111EB)
    h ^= h >> U64(31)
    return h


def word_hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span: eight bytes at a time, mixed into what came before."""
    if not len(starts):
        return np.zeros(0, U64)
    padded = np.zeros(len(buf) + 8, np.uint8)
    padded[: len(buf)] = buf
    eight = np.ndarray((len(buf) + 1,), "<u8", padded, strides=(1,))
    size = ends - starts
    h = mix((eight[starts] & _LOW_BYTES[np.minimum(size, 8)]) + U64(0x632BE59BD9B4E019) * size.astype(U64))
    long, at = np.flatnonzero(size > 8), 8
    while len(long):
        left = size[long] - at
        part = eight[starts[long] + at] & _LOW_BYTES[np.minimum(left, 8)]
        h[long] = mix(h[long] * U64(0x9E3779B97F4A7C15) + part)
        long, at = long[left > 8], at + 8
    return h


_MULT = _RNG.integers(1, 2**63, size=(2, 64), dtype=np.int64).astype(U64) * U64(2) + U64(1)


def multipliers(n: int, which: int) -> np.ndarray:
    if n <= 64:
        return _MULT[which][:n]
    return np.random.default_rng(97 + which).integers(1, 2**63, size=n, dtype=np.int64).astype(U64) * U64(2) + U64(1)


def window_hashes(words: np.ndarray, size: int, which: int = 0) -> np.ndarray:
    """Hash of every run of `size` consecutive word hashes (len(words) - size + 1 of them)."""
    n = len(words) - size + 1
    if n <= 0:
        return np.zeros(0, U64)
    m = multipliers(size, which)
    h = words[:n] * m[0]
    for j in range(1, size):
        h += words[j : j + n] * m[j]
    return mix(h)


def window_owner(bounds: np.ndarray, size: int, n_words: int) -> tuple[np.ndarray, np.ndarray]:
    """For every run of `size` words that lies in one text: its first word, and its text."""
    counts = np.diff(bounds)
    per = np.maximum(counts - size + 1, 0)
    text = np.repeat(np.arange(len(counts)), per)
    first = np.arange(int(per.sum())) - np.repeat(np.cumsum(per) - per, per) + np.repeat(bounds[:-1], per)
    return first, text


# ---------------------------------------------------------------- payloads of block-to-shard exchanges
def pack_gaps(values: np.ndarray) -> bytes:
    """Sorted values below 2^62 as gaps of seven bits a byte (a set top bit: more follows)."""
    if not len(values):
        return b""
    gaps = np.diff(values.astype(np.int64), prepend=np.int64(0))
    width = np.ones(len(gaps), np.int64)
    for k in range(7, 63, 7):
        more = gaps >= 1 << k
        if not more.any():
            break
        width += more
    at = np.cumsum(width) - width
    out = np.empty(int(width.sum()), np.uint8)
    for k in range(int(width.max())):
        sel = slice(None) if k == 0 else np.flatnonzero(width > k)
        out[at[sel] + k] = ((gaps[sel] >> (7 * k)) & 127) | np.where(width[sel] > k + 1, 128, 0)
    return out.tobytes()


def unpack_gaps(data: bytes) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8)
    ends = np.flatnonzero(raw < 128)
    starts = np.concatenate([[0], ends[:-1] + 1]).astype(np.int64)[: len(ends)]
    width = ends - starts + 1
    gaps = (raw[starts] & 127).astype(np.int64)
    for k in range(1, int(width.max()) if len(width) else 0):
        sel = np.flatnonzero(width > k)
        gaps[sel] |= (raw[starts[sel] + k] & 127).astype(np.int64) << (7 * k)
    return np.cumsum(gaps)


def distinct(values: np.ndarray) -> np.ndarray:
    """Sorted distinct values (a sort beats hashing on arrays of this size)."""
    if not len(values):
        return values
    values = np.sort(values)
    new = np.ones(len(values), bool)
    new[1:] = values[1:] != values[:-1]
    return values[new]


def members(table: np.ndarray, values: np.ndarray, log_size: int = 22) -> np.ndarray:
    """Which values are in the sorted table: a folded bitmap first, an exact search for what passes it."""
    mask = table.dtype.type((1 << log_size) - 1)
    flag = np.zeros(1 << log_size, bool)
    flag[(table & mask).astype(np.int64)] = True
    out = flag[(values & mask).astype(np.int64)]
    at = np.flatnonzero(out)
    out[at] = in_sorted(table, values[at])
    return out


def in_sorted(table: np.ndarray, values: np.ndarray) -> np.ndarray:
    if not len(table):
        return np.zeros(len(values), bool)
    at = np.searchsorted(table, values)
    at[at == len(table)] = 0
    return table[at] == values


def blocked(docs: DataFrame, n_blocks: int) -> DataFrame:
    """(block, doc_id, text): whole documents dealt by a hash of the id, for repeated passes over the same blocks."""
    return docs.select(
        F.pmod(F.xxhash64("doc_id", F.lit(17)), F.lit(n_blocks)).cast("int").alias("block"),
        F.col("doc_id").cast("long").alias("doc_id"),
        F.col("text").cast("string").alias("text"),
    )


def ids_of(column) -> tuple[np.ndarray, np.ndarray]:
    """Ids as int64 with nulls as the largest value, and which were null."""
    arr = _flat(column)
    null = np.asarray(pc.is_null(arr))
    return np.asarray(pc.fill_null(arr, np.iinfo(np.int64).max)).astype(np.int64), null


def id_column(ids: np.ndarray, null: np.ndarray) -> pa.Array:
    return pa.array(ids, type=pa.int64(), mask=null)


def components(edges: DataFrame, name: str, most_rounds: int = 60) -> DataFrame:
    """Connected components of (a, b) links: rows (id, component) for every id in a link; component is the least id.

    Alternating stars: every node hooks its larger neighbours, then its smaller ones, onto the least
    node it knows, so the number of rounds grows with the logarithm of a component's size.
    A node's neighbours are never gathered into a list; each round is two aggregations and two joins,
    cut by a table in the shared folder.
    """
    e = edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).where("a <> b")
    e = e.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    e = materialize(e, f"{name}-links")
    for _ in range(most_rounds):
        if _is_stars(e):
            break
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
        large = large.union(least.where("m < u").select("u", F.col("m").alias("v"))).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
        small = small.union(least.select("u", F.col("m").alias("v"))).distinct()
        done, e = e, materialize(small, f"{name}-round")
        discard(done)
    else:
        raise RuntimeError("components did not settle")
    members = e.select(F.col("u").alias("id"), F.col("v").alias("component"))
    return members.union(e.select("v").distinct().select(F.col("v").alias("id"), F.col("v").alias("component")))


def _is_stars(e: DataFrame) -> bool:
    """Whether every u has one v, which is no u itself."""
    ends = e.select(F.col("u").alias("x"), F.lit(1).alias("up"), F.lit(0).alias("root")).union(e.select("v", F.lit(0), F.lit(1)))
    return ends.groupBy("x").agg(F.sum("up").alias("up"), F.max("root").alias("root")).where("up > 1 or (up = 1 and root = 1)").isEmpty()
