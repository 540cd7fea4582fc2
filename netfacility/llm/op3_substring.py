"""Substring deduplication with a count-min prefilter over word windows.

1. Every block of documents makes two rows of a count-min sketch over its windows of 13 words.  The
   rows are kept sparse (sorted cells, counts saturating at two) and merged shard by shard; a shard
   answers each block with one bit per cell: did anything else fall in it?
2. A window whose cells are all among these is a candidate.  Sketch counts only overestimate, so no
   repeated window is lost.  Candidates alone are grouped exactly, by a 96-bit fingerprint with the
   least document id that starts them, and again answered with one bit per entry.
3. Each block removes the words covered by a window that a smaller document id starts too.

A block sends a window once however often it holds it, so a passage that a third of all documents
share costs one entry per block.  Nothing is broadcast or collected; the driver learns the
number of bytes and nothing else.

Edge cases: null or empty text has no words (kept_sha256 of the empty string); fewer than 13 words: no
window; equal doc_ids don't remove each other's words; a null doc_id counts as larger than all others and
is returned as null; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netfacility.llm.common import U64, blocked, chunks, distinct, id_column, ids_of, materialize, members, next_pow2, pack_gaps, text_buffer, text_size, unpack_gaps, window_hashes, window_owner, word_hashes, word_spans

WINDOW = 13
ROWS = 2
ROW_MULT = (U64(0xD6E8FEB86659FD93), U64(0xA0761D6478BD642F))
REPLY = pa.schema([("block", pa.int32()), ("phase", pa.int32()), ("shard", pa.int32()), ("payload", pa.binary())])
REPLY_DDL = "block int, phase int, shard int, payload binary"
OUT_DDL = "doc_id long, n_words long, n_removed long, kept_sha256 string"


class _Block:
    """Windows of one block of documents: hashes, first words, texts."""

    def __init__(self, table: pa.Table, size: int, second: bool):
        self.ids, self.null = ids_of(table.column("doc_id"))
        buf, offsets = text_buffer(table.column("text"))
        one, two, first, text, bounds, base = [], [], [], [], [np.zeros(1, np.int64)], 0
        for lo, _, part, off in chunks(buf, offsets):
            s, e, b = word_spans(part, off)
            w = word_hashes(part, s, e)
            f, t = window_owner(b, size, len(w))
            one.append(window_hashes(w, size, 0)[f] if len(f) else np.zeros(0, U64))
            if second:
                two.append(window_hashes(w, size, 1)[f] if len(f) else np.zeros(0, U64))
            first.append(f + base)
            text.append(t + lo)
            bounds.append(b[1:] + base)
            base += len(w)
        cat = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
        self.one, self.two = cat(one, U64), cat(two, U64)
        self.first, self.text = cat(first, np.int64), cat(text, np.int64)
        self.bounds = np.concatenate(bounds)
        self.buf, self.offsets = buf, offsets

    def cells(self, row: int, log_width: int, at=slice(None)) -> np.ndarray:
        return ((self.one[at] * ROW_MULT[row]) >> U64(64 - log_width)).astype(np.int64)

    def candidates(self, replies: dict, log_width: int) -> np.ndarray:
        """Windows whose estimated count is two or more."""
        keep = np.arange(len(self.one))
        for row in range(ROWS):
            repeated = np.concatenate([unpack_gaps(p) for _, p in sorted(replies.get(row, {}).items())] or [np.zeros(0, np.int64)])
            keep = keep[members(repeated, self.cells(row, log_width, keep))]
        return keep

    def entries(self, at: np.ndarray):
        """The distinct candidate windows (fingerprint, least document), and the entry of each candidate."""
        one, two, doc = self.one[at], (self.two[at] >> U64(32)).astype(np.uint32), self.ids[self.text[at]]
        order = np.argsort(one)
        o, t, d = one[order], two[order], doc[order]
        new = np.ones(len(at), bool)
        new[1:] = o[1:] != o[:-1]
        if (~new[1:] & (t[1:] != t[:-1])).any():  # two windows share a 64-bit hash: order by both
            order = np.lexsort((two, one))
            o, t, d = one[order], two[order], doc[order]
            new[1:] = (o[1:] != o[:-1]) | (t[1:] != t[:-1])
        entry = np.empty(len(at), np.int64)
        entry[order] = np.cumsum(new) - 1
        least = np.minimum.reduceat(d, np.flatnonzero(new)) if len(d) else d
        return o[new], t[new], least, entry


def _bits(replies: dict, phase: int, n: int) -> np.ndarray:
    """The answer bits of a phase, in the order of the sorted keys that were asked."""
    got = [np.unpackbits(np.frombuffer(p[4:], np.uint8), count=int.from_bytes(p[:4], "little")) for _, p in sorted(replies.get(phase, {}).items())]
    flat = np.concatenate(got).astype(bool) if got else np.zeros(0, bool)
    if len(flat) != n:
        raise ValueError(f"answers for {len(flat)} of {n} keys")
    return flat


def _answer(mask: np.ndarray) -> bytes:
    return len(mask).to_bytes(4, "little") + np.packbits(mask).tobytes()


def _replies(table: pa.Table) -> dict:
    out: dict = {}
    for phase, shard, payload in zip(table["phase"].to_pylist(), table["shard"].to_pylist(), table["payload"].to_pylist(), strict=True):
        out.setdefault(phase, {})[shard] = payload
    return out


def _rows(rows: list) -> pa.Table:
    return pa.table([pa.array(c, type=f.type) for c, f in zip(zip(*rows, strict=True) if rows else [[]] * 4, REPLY, strict=True)], schema=REPLY)


def _sketch_of(size: int, log_width: int, log_shards: int):
    def run(table: pa.Table) -> pa.Table:
        block, rows = table["block"][0].as_py(), []
        b = _Block(table, size, second=False)
        for row in range(ROWS):
            cells = np.sort(b.cells(row, log_width))
            third = np.zeros(len(cells), bool)
            third[2:] = cells[2:] == cells[:-2]
            cells = cells[~third]
            cut = np.searchsorted(cells, np.arange(1 << log_shards) << (log_width - log_shards)).tolist() + [len(cells)]
            rows += [(block, row, s, pack_gaps(cells[cut[s] : cut[s + 1]])) for s in range(1 << log_shards) if cut[s] < cut[s + 1]]
        return _rows(rows)

    return run


def _merge_sketch(table: pa.Table) -> pa.Table:
    """One shard of one sketch row: every block's cells that hold two or more windows over all blocks."""
    phase, shard = table["phase"][0].as_py(), table["shard"][0].as_py()
    lists = [unpack_gaps(p) for p in table["payload"].to_pylist()]
    every = np.sort(np.concatenate(lists))
    repeated = distinct(every[1:][every[1:] == every[:-1]])
    answers = [(block, distinct(x[members(repeated, x)])) for block, x in zip(table["block"].to_pylist(), lists, strict=True)]
    return _rows([(block, phase, shard, pack_gaps(x)) for block, x in answers])


ENTRY = np.dtype([("one", "<u8"), ("two", "<u4"), ("doc", "<i8")])


def _ask_exact(size: int, log_width: int, log_shards: int):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return _rows([])
        b = _Block(left, size, second=True)
        one, two, doc, _ = b.entries(b.candidates(_replies(right), log_width))
        packed = np.empty(len(one), ENTRY)
        packed["one"], packed["two"], packed["doc"] = one, two, doc
        shard = (one >> U64(64 - log_shards)).astype(np.int64) if log_shards else np.zeros(len(one), np.int64)
        cut = np.searchsorted(shard, np.arange((1 << log_shards) + 1))
        block = left["block"][0].as_py()
        return _rows([(block, ROWS, s, packed[cut[s] : cut[s + 1]].tobytes()) for s in range(1 << log_shards) if cut[s] < cut[s + 1]])

    return run


def _resolve_exact(table: pa.Table) -> pa.Table:
    """One shard of candidate windows: does a smaller document than the block's own least one start it?"""
    shard = table["shard"][0].as_py()
    lists = [np.frombuffer(p, ENTRY) for p in table["payload"].to_pylist()]
    every = np.concatenate(lists)
    order = np.lexsort((every["doc"], every["two"], every["one"]))
    o, t = every["one"][order], every["two"][order]
    new = np.ones(len(o), bool)
    new[1:] = (o[1:] != o[:-1]) | (t[1:] != t[:-1])
    least = every["doc"][order][new][np.cumsum(new) - 1]
    smaller = np.empty(len(o), bool)
    smaller[order] = least < every["doc"][order]
    ends = np.cumsum([len(x) for x in lists])
    return _rows([(block, ROWS, shard, _answer(smaller[e - len(x) : e])) for block, x, e in zip(table["block"].to_pylist(), lists, ends, strict=True)])


def _strip(size: int, log_width: int):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        n = left.num_rows
        words, removed, digest = np.zeros(n, np.int64), np.zeros(n, np.int64), [""] * n
        if n:
            b, replies = _Block(left, size, second=True), _replies(right)
            at = b.candidates(replies, log_width)
            one, _, doc, entry = b.entries(at)
            elsewhere = _bits(replies, ROWS, len(one))
            gone = at[elsewhere[entry] | (b.ids[b.text[at]] > doc[entry])]
            cover = np.zeros(int(b.bounds[-1]) + size + 1, np.int32)
            np.add.at(cover, b.first[gone], 1)
            np.add.at(cover, b.first[gone] + size, -1)
            keep = np.cumsum(cover)[: int(b.bounds[-1])] == 0
            words = np.diff(b.bounds)
            before = np.concatenate([[0], np.cumsum(~keep)])
            removed = before[b.bounds[1:]] - before[b.bounds[:-1]]
            raw = b.buf.tobytes()
            for i in range(n):
                own = raw[b.offsets[i] : b.offsets[i + 1]].split()
                if removed[i]:
                    own = compress(own, keep[b.bounds[i] : b.bounds[i + 1]].tolist())
                digest[i] = hashlib.sha256(b" ".join(own)).hexdigest()
            ids = id_column(b.ids, b.null)
        else:
            ids = pa.array([], pa.int64())
        return pa.table({"doc_id": ids, "n_words": pa.array(words, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "kept_sha256": pa.array(digest, pa.string())})

    return run


def remove_repeated_windows(docs: DataFrame, window: int = WINDOW, block_bytes: int = 4_000_000, cells_per_byte: float = 0.75) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every document of `docs` (doc_id, text, ...).

    block_bytes: text in a block, which one task holds; cells_per_byte: width of a sketch row against the text
    (0.75 cells a byte is about four cells a window).
    """
    _, size = text_size(docs)
    n_blocks = max(1, -(-size // block_bytes))
    log_width = min(60, max(10, next_pow2(int(size * cells_per_byte) + 1).bit_length() - 1))
    log_shards = min(16, next_pow2(n_blocks).bit_length() - 1)
    base = blocked(docs, n_blocks)
    asked = base.groupBy("block").applyInArrow(_sketch_of(window, log_width, log_shards), REPLY_DDL)
    first = materialize(asked.groupBy("phase", "shard").applyInArrow(_merge_sketch, REPLY_DDL), "op3-sketch")
    asked = base.groupBy("block").cogroup(first.groupBy("block")).applyInArrow(_ask_exact(window, log_width, log_shards), REPLY_DDL)
    second = materialize(asked.groupBy("phase", "shard").applyInArrow(_resolve_exact, REPLY_DDL), "op3-exact")
    return base.groupBy("block").cogroup(first.union(second).groupBy("block")).applyInArrow(_strip(window, log_width), OUT_DDL)


def op3_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return remove_repeated_windows(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP3_SQL = r"""
WITH w AS (
  SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM documents
), win AS (
  SELECT doc_id, i, list_aggregate(words[i : i + 12], 'string_agg', ' ') AS k
  FROM (SELECT doc_id, words, unnest(generate_series(1, len(words) - 12)) AS i FROM w WHERE len(words) >= 13)
), first AS (
  SELECT k, min(doc_id) AS least FROM win GROUP BY k
), gone AS (
  SELECT DISTINCT doc_id, i + j AS pos FROM win JOIN first USING (k), (SELECT unnest(generate_series(0, 12)) AS j) WHERE least < doc_id
), each AS (
  SELECT doc_id, unnest(words) AS word, unnest(generate_series(1, len(words))) AS pos FROM w
), kept AS (
  SELECT e.doc_id, string_agg(e.word, ' ' ORDER BY e.pos) AS text, count(*) AS n
  FROM each e ANTI JOIN gone g ON e.doc_id = g.doc_id AND e.pos = g.pos GROUP BY e.doc_id
)
SELECT w.doc_id, CAST(len(words) AS BIGINT) AS n_words, CAST(len(words) - coalesce(n, 0) AS BIGINT) AS n_removed,
  sha256(coalesce(kept.text, '')) AS kept_sha256
FROM w LEFT JOIN kept ON kept.doc_id = w.doc_id
"""
