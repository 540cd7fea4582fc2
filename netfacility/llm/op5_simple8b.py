"""Token ids in Simple-8b words: a binary corpus format with blocks that decode on their own.

A 64-bit word holds a 4-bit selector and 60 bits of payload: 60/w ids of w bits each, for the widths below;
selector 14 holds one id of up to 32 bits and 15 escapes one.  Ids are packed in runs: the encoder takes, at each place, the
selector that covers most ids.  A block holds whole documents, its id count, the documents' ids and end offsets,
and starts at an id position that the file's manifest tells, so any block can be read
alone.  Files are Parquet rows written by Spark's own committer in a shared folder (any store Spark reaches), one
file for each range of doc_id, blocks in ascending order.

Both directions are vectorised: the encoder finds, for every id position, how many ids each
selector would cover and then follows the chain of chosen words; the decoder unpacks all words
of a selector at once.

Edge cases: null or empty text is the end id alone; doc_ids null sort first; equal doc_ids go by a hash of the text, then
by the text; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netfacility.llm.common import U64, _flat, chunks, materialize, text_buffer, text_size

# Fixed values of the format: ids in a word, and bits of each, by selector 1..14; selector 15 is an escape.
COUNTS = (60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1)
WIDTHS = (1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 32)
ESCAPE = 15
STEPS = np.array([0, *COUNTS, 1], np.int64)
BITS = np.maximum(np.frexp(np.arange(65536, dtype=np.float64))[1], 1).astype(np.uint8)


def encode(ids: np.ndarray) -> bytes:
    """Pack unsigned 32-bit ids into Simple-8b words (little-endian)."""
    n = len(ids)
    if not n:
        return b""
    bits = BITS[np.minimum(ids, 65535)]
    large = np.flatnonzero(ids > 65535)
    bits[large] = np.frexp(ids[large].astype(np.float64))[1]
    ids = ids.astype(U64)
    choice = np.full(n, ESCAPE, np.uint8)
    peak, span = bits, 1  # peak[i]: widest of span ids from i on, grown from the shortest selector up
    for sel in range(len(COUNTS), 0, -1):
        count, width = COUNTS[sel - 1], WIDTHS[sel - 1]
        if count > n:
            break
        while span < count:
            grow = min(span, count - span)
            peak = np.maximum(peak[: len(peak) - grow], peak[grow:])
            span += grow
        fits = peak <= min(width, 60 // count if count > 1 else 32)
        if not fits.any():
            break  # longer runs hold these and need fewer bits still
        choice[: len(fits)][fits] = sel
    # the chain of word starts
    nxt = (np.arange(n) + STEPS[choice]).tolist()
    i, starts = 0, []
    push = starts.append
    while i < n:
        push(i)
        i = nxt[i]
    starts = np.array(starts, np.int64)
    sel = choice[starts]
    words = sel.astype(U64) << U64(60)
    for s in np.unique(sel):
        rows = np.flatnonzero(sel == s)
        count, width = (1, 32) if s == ESCAPE else (COUNTS[s - 1], WIDTHS[s - 1])
        at, packed = starts[rows], np.zeros(len(rows), U64)
        for j in range(count):
            packed |= ids[at + j] << U64(j * width)
        words[rows] |= packed
    return words.astype("<u8").tobytes()


def decode(data: bytes, n: int) -> np.ndarray:
    """The n ids of encode's bytes, as uint32."""
    words = np.frombuffer(data, "<u8").astype(U64)
    sel = (words >> U64(60)).astype(np.int64)
    counts = STEPS[sel]
    at = np.cumsum(counts) - counts
    out = np.zeros(int(counts.sum()), np.uint32)
    for s in np.unique(sel):
        rows = np.flatnonzero(sel == s)
        count, width = (1, 32) if s == ESCAPE else (COUNTS[s - 1], WIDTHS[s - 1])
        own, to, low = words[rows], at[rows], U64((1 << width) - 1)
        for j in range(count):
            out[to + j] = (own >> U64(j * width)) & low
    if len(out) != n:
        raise ValueError(f"block holds {len(out)} ids, its header says {n}")
    return out


# ---------------------------------------------------------------- tokenizing, with a bounded memo of pieces
# Kinds of bytes.  Where two characters of the kinds LETTER, MARK and DIGIT meet and their kinds differ, a unit of the
# byte-level pre-tokenizer ends; it also ends before a single space between two of them, and on both sides of a single line
# feed.  Apostrophes (contractions), other white space and characters of any other kind are left inside a piece.
OTHER, LETTER, MARK, DIGIT, APOSTROPHE, SPACE, LINE = range(7)
KINDS = np.zeros(256, np.uint8)
for _c in range(33, 127):
    KINDS[_c] = LETTER if chr(_c).isalpha() else DIGIT if chr(_c).isdigit() else APOSTROPHE if _c == 39 else MARK
KINDS[32], KINDS[10] = SPACE, LINE
MEMO_PIECES = 800_000
_STATE: dict = {}


class Pieces:
    """Distinct pieces seen so far and their ids: piece -> code; the ids of a code lie on end in one table."""

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.whole = [t.content.encode() for t in self.tok.get_added_tokens_decoder().values()]
        vocabulary = self.tok.get_vocab()
        self.opens = np.zeros(max(vocabulary.values()) + 1, bool)  # tokens that begin with the byte alphabet's space
        self.opens[[i for t, i in vocabulary.items() if t.startswith("\u0120")]] = True
        self.line = self._ids("\n")
        self.clear()

    def clear(self) -> None:
        self.code: dict[bytes, int] = {}
        self.table, self.used = np.zeros(1 << 16, np.uint32), 0
        self.begin, self.size = np.zeros(1 << 12, np.int64), np.zeros(1 << 12, np.int64)

    def _ids(self, text: str) -> np.ndarray:
        return np.array(self.tok.encode(text, add_special_tokens=False).ids, np.uint32)

    def _add(self, pieces: list[bytes], ids: np.ndarray, size: np.ndarray) -> None:
        n = len(self.code)
        while self.used + len(ids) > len(self.table):
            self.table = np.concatenate([self.table, np.zeros_like(self.table)])
        while n + len(pieces) > len(self.size):
            self.begin, self.size = np.concatenate([self.begin, np.zeros_like(self.begin)]), np.concatenate([self.size, np.zeros_like(self.size)])
        self.table[self.used : self.used + len(ids)] = ids
        self.begin[n : n + len(pieces)] = self.used + np.cumsum(size) - size
        self.size[n : n + len(pieces)] = size
        self.code.update(zip(pieces, range(n, n + len(pieces)), strict=True))
        self.used += len(ids)

    def learn(self, fresh: list[bytes]) -> None:
        """Encode new pieces.  Letters, with or without a space before them, go to the library many at a time."""
        spaced, bare, rest = [], [], []
        for x in fresh:
            text = x.decode()
            (spaced if text[:1] == " " and text[1:].isalpha() else bare if text.isalpha() else rest).append(text)
        for i in range(0, len(spaced), 5000):
            part = spaced[i : i + 5000]
            ids = np.concatenate([np.array(e.ids, np.uint32) for e in self.tok.encode_batch_fast(["".join(part[j : j + 500]) for j in range(0, len(part), 500)], add_special_tokens=False)])
            first = np.flatnonzero(self.opens[ids])
            self._add([x.encode() for x in part], ids, np.diff(np.append(first, len(ids))))
        line = self.line[0] if len(self.line) == 1 else None
        for i in range(0, len(bare) if line is not None else 0, 500):
            part = bare[i : i + 500]
            ids = self._ids("\n".join(part))
            cut = np.flatnonzero(ids == line)
            self._add([x.encode() for x in part], ids[ids != line], np.diff(np.concatenate([[-1], cut, [len(ids)]])) - 1)
        rest += bare if line is None else []
        for i in range(0, len(rest), 5000):
            part = rest[i : i + 5000]
            got = [np.array(e.ids, np.uint32) for e in self.tok.encode_batch_fast(part, add_special_tokens=False)]
            self._add([x.encode() for x in part], np.concatenate(got), np.array([len(x) for x in got], np.int64))


def _pieces(path: str) -> Pieces:
    if _STATE.get("path") != path:
        _STATE.update(path=path, pieces=Pieces(path))
    return _STATE["pieces"]


def piece_starts(buf: np.ndarray, offsets: np.ndarray, whole: list[bytes]) -> np.ndarray:
    """Places inside texts where a unit of the pre-tokenizer is certain to begin; none in texts that hold a string of `whole`."""
    n = len(buf)
    if n < 3:
        return np.zeros(0, np.int64)
    kind = KINDS[buf]
    # two-byte characters U+00C0 to U+024F are letters, but for the signs of multiplication and division
    lead = np.flatnonzero((buf[:-1] >= 0xC3) & (buf[:-1] <= 0xC9))
    lead = lead[(buf[lead] != 0xC3) | ((buf[lead + 1] != 0x97) & (buf[lead + 1] != 0xB7))]
    kind[lead] = kind[lead + 1] = LETTER
    firm = (kind >= LETTER) & (kind <= APOSTROPHE)
    unit = firm & (kind != APOSTROPHE)
    start = np.zeros(n, bool)
    start[1:] = unit[1:] & unit[:-1] & (kind[1:] != kind[:-1])
    between = np.zeros(n, bool)
    between[1:-1] = firm[:-2] & firm[2:]
    start |= between & (kind == SPACE)
    line = np.flatnonzero(between & (kind == LINE))
    start[line] = start[line + 1] = True
    start[offsets[(offsets > 0) & (offsets < n)]] = False
    data = buf.tobytes()
    for mark in whole:
        at = data.find(mark)
        while at >= 0:
            text = int(np.searchsorted(offsets, at, side="right")) - 1
            start[offsets[text] : offsets[text + 1]] = False
            at = data.find(mark, max(at + 1, int(offsets[text + 1])))
    return np.flatnonzero(start)


def token_ids(buf: np.ndarray, offsets: np.ndarray, path: str, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """(ids of all texts on end, ids of each text) as the tokenizers library gives them, `end_id` after each text.

    Texts are cut where a unit of the pre-tokenizer is certain to begin, so that each distinct piece is encoded once; texts that hold an
    added token's string go to the library whole.
    """
    pieces = _pieces(path)
    if len(pieces.code) > MEMO_PIECES:
        pieces.clear()
    n = len(offsets) - 1
    inner = piece_starts(buf, offsets, pieces.whole)
    filled = np.flatnonzero(offsets[1:] > offsets[:-1])
    starts = np.sort(np.concatenate([inner, offsets[filled]]))
    bounds = np.append(starts, len(buf)).astype(np.int32)
    words = pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(bounds), pa.py_buffer(np.ascontiguousarray(buf))]).dictionary_encode()
    known = words.dictionary.to_pylist()
    pieces.learn([x for x in known if x not in pieces.code])
    code = np.fromiter(map(pieces.code.__getitem__, known), np.int64, len(known))[np.asarray(words.indices)] if len(known) else np.zeros(0, np.int64)
    size = pieces.size[code]
    last = np.searchsorted(starts, offsets[1:], side="left")  # pieces before the end of each text
    upto = np.concatenate([[0], np.cumsum(size)])
    count = np.diff(upto[np.concatenate([[0], last])]) + 1
    total = int(upto[-1])
    take = np.repeat(pieces.begin[code] - upto[:-1], size) + np.arange(total)
    out = np.empty(total + n, np.uint32)
    ends = np.cumsum(count) - 1
    text = np.ones(total + n, bool)
    text[ends] = False
    out[text] = pieces.table[take]
    out[ends] = end_id
    return out, count


BLOCK_DDL = "part int, block int, n_ids long, doc_ids array<long>, ends array<long>, words binary"
BLOCK_SCHEMA = pa.schema([("part", pa.int32()), ("block", pa.int32()), ("n_ids", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("ends", pa.list_(pa.int64())), ("words", pa.binary())])


def _write_blocks(path: str, end_id: int, block_ids: int):
    def run(batches):
        part = block = held = 0
        docs, ids, counts = [], [], []

        def flush():
            nonlocal block, docs, ids, counts, held
            flat = np.concatenate(ids)
            ends = np.cumsum(np.concatenate(counts))
            names = pa.concat_arrays(docs)
            one = pa.array([0, len(names)], pa.int32())
            row = pa.record_batch([pa.array([part], pa.int32()), pa.array([block], pa.int32()), pa.array([len(flat)], pa.int64()), pa.ListArray.from_arrays(one, names), pa.ListArray.from_arrays(one, pa.array(ends)), pa.array([encode(flat)], pa.binary())], schema=BLOCK_SCHEMA)
            block, held, docs, ids, counts = block + 1, 0, [], [], []
            return row

        for batch in batches:
            part = batch.column("part")[0].as_py() if batch.num_rows else part
            buf, off = text_buffer(batch.column("text"))
            names = _flat(batch.column("doc_id"))
            for lo, _, piece, o in chunks(buf, off, 4_000_000):
                got, count = token_ids(piece, o, path, end_id)
                upto = np.concatenate([[0], np.cumsum(count)])
                at = 0
                while at < len(count):
                    # whole texts until the block holds block_ids ids
                    to = min(len(count), int(np.searchsorted(upto, upto[at] + block_ids - held, side="left")))
                    to = max(to, at + 1)
                    docs.append(names.slice(lo + at, to - at))
                    ids.append(got[upto[at] : upto[to]])
                    counts.append(count[at:to])
                    held += int(upto[to] - upto[at])
                    at = to
                    if held >= block_ids:
                        yield flush()
        if docs:
            yield flush()

    return run


def write_corpus(docs: DataFrame, tokenizer: str, path: str | None = None, end_id: int = 2, block_ids: int = 65_536, part_bytes: int = 12_000_000) -> DataFrame:
    """Tokenize `docs` in ascending doc_id order and write the block files to `path` (default: the shared folder); returns the table of blocks, read back."""
    _, size = text_size(docs)
    parts = max(1, -(-size // part_bytes))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    order = [F.col("doc_id").asc_nulls_first(), F.xxhash64("text"), F.col("text")]
    ordered = rows.repartitionByRange(parts, *order[:2]).sortWithinPartitions(*order)
    ordered = ordered.withColumn("part", F.spark_partition_id())
    return materialize(ordered.mapInArrow(_write_blocks(tokenizer, end_id, block_ids), BLOCK_DDL), "op5-blocks", path)


SHELF = 4096  # files whose running sum one task takes


def manifest(blocks: DataFrame) -> DataFrame:
    """(part, block, first_id): where every block's ids start in the whole corpus.

    One row a block and only its counts are read.  Running sums go within a file, over the files of a shelf, and over the
    shelves (one row for 4,096 files).
    """
    before = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    counts = blocks.select("part", "block", "n_ids")
    files = counts.groupBy("part").agg(F.sum("n_ids").alias("ids")).withColumn("shelf", F.floor(F.col("part") / SHELF))
    shelves = files.groupBy("shelf").agg(F.sum("ids").alias("ids"))
    shelves = shelves.select("shelf", F.coalesce(F.sum("ids").over(before(Window.orderBy("shelf"))), F.lit(0)).alias("base"))
    files = files.withColumn("here", F.coalesce(F.sum("ids").over(before(Window.partitionBy("shelf").orderBy("part"))), F.lit(0)))
    files = files.join(shelves.hint("merge"), "shelf").select("part", (F.col("base") + F.col("here")).alias("before"))
    inside = before(Window.partitionBy("part").orderBy("block"))
    local = counts.select("part", "block", F.coalesce(F.sum("n_ids").over(inside), F.lit(0)).alias("within"))
    return local.join(files.hint("merge"), "part").select("part", "block", (F.col("before") + F.col("within")).alias("first_id"))


READ_DDL = "doc_id long, at long, n_tokens long, ids_crc32 long, part int, block int"


def _read_blocks(batches):
    for batch in batches:
        for r in range(batch.num_rows):
            row = {f: batch.column(f)[r] for f in ("part", "block", "n_ids", "doc_ids", "ends", "words")}
            n = row["n_ids"].as_py()
            ids = decode(row["words"].as_py(), n).astype("<u4")
            ends = np.asarray(_flat(row["ends"].values)).astype(np.int64)
            starts = np.concatenate([[0], ends[:-1]])
            raw = memoryview(ids.tobytes())
            crc = [zlib.crc32(raw[4 * s : 4 * e]) for s, e in zip(starts.tolist(), ends.tolist(), strict=True)]
            docs = row["doc_ids"].values
            k = len(docs)
            yield pa.record_batch([docs.cast(pa.int64()), pa.array(starts), pa.array(ends - starts), pa.array(crc, pa.int64()), pa.array([row["part"].as_py()] * k, pa.int32()), pa.array([row["block"].as_py()] * k, pa.int32())], names=["doc_id", "at", "n_tokens", "ids_crc32", "part", "block"])


def read_corpus(blocks: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, decoded from the block files."""
    docs = blocks.mapInArrow(_read_blocks, READ_DDL)
    return docs.join(manifest(blocks).hint("merge"), ["part", "block"]).select("doc_id", (F.col("first_id") + F.col("at")).alias("start"), "n_tokens", "ids_crc32")


def op5_simple8b(spark, sf_dir: str) -> DataFrame:
    from netfacility import _tokenizer_assets

    return read_corpus(write_corpus(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("byte_bpe_50k.json")))
