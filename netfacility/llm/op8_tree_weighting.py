"""Language-model scoring by context-tree weighting over bytes.

Model.  A byte is eight binary decisions along a binary tree of 255 nodes.  For every context of 0 to DEPTH preceding bytes and
every node, a Krichevsky-Trofimov estimator counts zeros and ones in the training texts; each context's
probability is the even mixture of its own estimate and the product of its extensions', down to
DEPTH.  The trained mixture is then read as a predictive distribution: at each context the weight of its own
estimate is its share of that mixture.  Texts are lower-cased (A-Z), preceded by DEPTH zero bytes and closed by one 0xFF byte, which no
UTF-8 text holds, so that the probabilities of all texts sum to one.

How it runs.  Blocks of whole documents each send their distinct (context, byte) strings with training counts
and their distinct words with training counts, once each.  A string goes to a shard by its last two context bytes, so a shard
holds whole subtrees of depth two; words go to shards by hash.  Shards add up, pass their counts and mixtures upward to the
contexts of one byte, and answer every block with the log-probability (or count) of what it asked for, aligned with its own
list.  Only the table above the shards (255 nodes of at most 257 contexts) and the totals N and V pass through the driver.  What is
gathered grows with the distinct strings and words of the input; no model is broadcast.  The number of shards grows with the
square root of the number of blocks, since distinct strings grow more slowly than the text.

Edge cases: null or empty text scores as the empty text (one end token, one end byte); a null doc_id is scored
as held out and returned as null (crc32 of null is null); repeated rows count repeatedly; extra columns are ignored;
an empty table gives an empty result; without any training text every estimator answers one half.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netfacility.llm.common import LOWER, U64, blocked, chunks, discard, id_column, ids_of, materialize, next_pow2, pack_gaps, text_buffer, text_size, unpack_gaps, word_hashes, word_spans

DEPTH = 5
MOST_DEPTH = 6  # a string of depth + 1 bytes is a code below 2^56
LOG_HALF = np.log(0.5)
ASK_DDL = "block int, kind int, shard int, keys binary, counts binary"
ASK = pa.schema([("block", pa.int32()), ("kind", pa.int32()), ("shard", pa.int32()), ("keys", pa.binary()), ("counts", pa.binary())])
REPLY_DDL = "block int, kind int, shard int, payload binary, total long, distinct long"
REPLY = pa.schema([("block", pa.int32()), ("kind", pa.int32()), ("shard", pa.int32()), ("payload", pa.binary()), ("total", pa.int64()), ("distinct", pa.int64())])
UPPER_DDL = "context int, node int, zeros double, ones double, below double"
STRINGS, WORDS = 0, 1


def _table(rows: list, schema: pa.Schema) -> pa.Table:
    cols = list(zip(*rows, strict=True)) if rows else [[]] * len(schema)
    return pa.table([pa.array(c, type=f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)


def log_gamma(x: np.ndarray) -> np.ndarray:
    """ln Gamma for x > 0: shift up by eight, then Stirling's series."""
    y = np.asarray(x, np.float64)
    shift = np.zeros_like(y)
    small = y < 8
    z = np.where(small, y, 1.0)
    for k in range(8):
        shift += np.log(z + k)
    y = np.where(small, y + 8, y)
    r = 1 / (y * y)
    series = (1 / 12 - r * (1 / 360 - r * (1 / 1260 - r / 1680))) / y
    return (y - 0.5) * np.log(y) - y + 0.9189385332046727 + series - np.where(small, shift, 0)


def log_kt(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """Log of the Krichevsky-Trofimov block probability."""
    return log_gamma(zeros + 0.5) + log_gamma(ones + 0.5) - log_gamma(zeros + ones + 1.0) - np.log(np.pi)


def shard_of_pairs(log_shards: int) -> np.ndarray:
    """The shard of every pair of last context bytes."""
    spread = np.arange(65536, dtype=U64) * U64(0x9E3779B97F4A7C15)
    return (spread >> U64(64 - log_shards)).astype(np.uint16) if log_shards else np.zeros(65536, np.uint16)


def by_shard(codes: np.ndarray, depth: int, log_shards: int) -> tuple[np.ndarray, np.ndarray]:
    """The order that puts sorted codes shard by shard, and where each shard begins (one more at the end)."""
    top = min(2, depth)
    shard = shard_of_pairs(log_shards)[(codes >> U64(8 * (depth + 1 - top))).astype(np.int64)]
    order = np.argsort(shard, kind="stable")
    return order, np.searchsorted(shard[order], np.arange((1 << log_shards) + 1))


class _Block:
    """One block: its (context, byte) strings and words, by document."""

    def __init__(self, table: pa.Table, depth: int):
        self.ids, self.null = ids_of(table.column("doc_id"))
        self.learns = np.array([not n and zlib.crc32(str(i).encode()) % 7 != 2 for i, n in zip(self.ids.tolist(), self.null.tolist(), strict=True)], bool)
        raw, off = text_buffer(table.column("text"))
        raw, n = LOWER[raw], len(off) - 1
        grams, owners, words, word_bounds, base = [], [], [], [np.zeros(1, np.int64)], 0
        for lo, hi, part, o in chunks(raw, off):
            k = hi - lo
            size = len(part) + k * (depth + 1)
            text = np.zeros(size, np.uint8)
            owner = np.repeat(np.arange(lo, hi, dtype=np.int32), np.diff(o) + depth + 1)
            text[np.arange(len(part)) + (np.repeat(np.arange(k), np.diff(o)) + 1) * depth + np.repeat(np.arange(k), np.diff(o))] = part
            ends = o[1:] + np.arange(1, k + 1) * (depth + 1) - 1
            text[ends] = 0xFF
            code = np.zeros(size - depth, U64)
            for j in (*range(depth - 1, -1, -1), depth):  # the nearest context byte first, the byte itself last
                code = (code << U64(8)) | text[j : size - depth + j]
            real = np.ones(size, bool)
            begin = ends - np.diff(o) - depth
            for j in range(depth):
                real[begin + j] = False
            real = real[depth:]
            grams.append(code[real])
            owners.append(owner[depth:][real])
            s, e, b = word_spans(part, o)
            words.append(word_hashes(part, s, e))
            word_bounds.append(b[1:] + base)
            base += len(s)
        self.grams = np.concatenate(grams) if grams else np.zeros(0, U64)
        self.owners = np.concatenate(owners) if owners else np.zeros(0, np.int32)
        self.words = np.concatenate(words) if words else np.zeros(0, U64)
        self.bounds = np.concatenate(word_bounds)
        self.n = n

    def strings(self, counted: bool):
        """Distinct strings in ascending order, training counts, and each string's place."""
        unique, place = np.unique(self.grams, return_inverse=True)
        counts = np.bincount(place[self.learns[self.owners]], minlength=len(unique)) if counted else None
        return unique, counts, place

    def word_list(self, counted: bool):
        unique, inverse = np.unique(self.words, return_inverse=True)
        text = np.repeat(np.arange(self.n), np.diff(self.bounds))
        counts = np.bincount(inverse, weights=self.learns[text], minlength=len(unique)).astype(np.int64) if counted else None
        return unique, counts, inverse, text


def _ask(depth: int, log_shards: int):
    def run(table: pa.Table) -> pa.Table:
        block, rows = table["block"][0].as_py(), []
        b = _Block(table, depth)
        keys, counts, _ = b.strings(True)
        order, cut = by_shard(keys, depth, log_shards)
        keys, counts = keys[order], counts[order]
        for s in np.flatnonzero(cut[1:] > cut[:-1]).tolist():
            own = slice(cut[s], cut[s + 1])
            rows.append((block, STRINGS, s, pack_gaps(keys[own]), pack_gaps(np.cumsum(counts[own]))))
        keys, counts, _, _ = b.word_list(True)
        shard = (keys >> U64(64 - log_shards)).astype(np.int64) if log_shards else np.zeros(len(keys), np.int64)
        cut = np.searchsorted(shard, np.arange((1 << log_shards) + 1))
        rows += [(block, WORDS, s, keys[cut[s] : cut[s + 1]].tobytes(), counts[cut[s] : cut[s + 1]].astype("<i4").tobytes()) for s in range(1 << log_shards) if cut[s] < cut[s + 1]]
        return _table(rows, ASK)

    return run


def _add_up(lists: list, counts: list):
    unique, inverse = np.unique(np.concatenate(lists), return_inverse=True)
    total = np.bincount(inverse, weights=np.concatenate(counts), minlength=len(unique))
    return unique, total, inverse


def _add_strings(table: pa.Table):
    lists = [unpack_gaps(k).astype(U64) for k in table["keys"].to_pylist()]
    counts = [np.diff(unpack_gaps(c), prepend=0) for c in table["counts"].to_pylist()]
    return lists, *_add_up(lists, counts)


def _word_counts(table: pa.Table) -> pa.Table:
    shard = table["shard"][0].as_py()
    lists = [np.frombuffer(k, "<u8") for k in table["keys"].to_pylist()]
    _, total, inverse = _add_up(lists, [np.frombuffer(c, "<i4") for c in table["counts"].to_pylist()])
    answer, at, rows = total[inverse].astype("<i8"), 0, []
    whole, distinct = int(total.sum()), int((total > 0).sum())
    for block, x in zip(table["block"].to_pylist(), lists, strict=True):
        rows.append((block, WORDS, shard, answer[at : at + len(x)].tobytes(), whole, distinct))
        at += len(x)
    return _table(rows, REPLY)


class _Subtree:
    """All contexts of `top` to `depth` bytes of one shard: counts and mixtures by level and bit."""

    def __init__(self, strings: np.ndarray, counts: np.ndarray, depth: int):
        self.depth, self.top, self.levels = depth, min(2, depth), {}
        seen = counts > 0
        keys, weight = strings[seen], counts[seen]
        below = None  # by bit: (context and node, log mixture) of the level further down
        for d in range(depth, self.top - 1, -1):
            if d < depth:
                keys, inverse = np.unique(self._shorter(keys), return_inverse=True)
                weight = np.bincount(inverse, weights=weight, minlength=len(keys))
            level, mixed = [], []
            for k in range(8):
                node, start, bit = self._nodes(keys, k)
                ones = np.add.reduceat(weight * bit, start) if len(start) else np.zeros(0)
                zeros = np.add.reduceat(weight * (1 - bit), start) if len(start) else np.zeros(0)
                log_w, share = log_kt(zeros, ones), np.ones(len(node))
                if below is not None:
                    own = LOG_HALF + log_w
                    parent = np.searchsorted(node, self._shorter(below[k][0]))
                    log_w = np.logaddexp(own, LOG_HALF + np.bincount(parent, weights=below[k][1], minlength=len(node)))
                    share = np.exp(own - log_w)
                level.append((node, zeros, ones, share))
                mixed.append((node, log_w))
            self.levels[d], below = level, mixed
        self.mixed = below

    @staticmethod
    def _shorter(keys: np.ndarray) -> np.ndarray:
        """(context, byte or node) with the context's farthest byte left out."""
        return ((keys >> U64(16)) << U64(8)) | (keys & U64(255))

    @staticmethod
    def _nodes(keys: np.ndarray, k: int):
        """Distinct (context, node) of bit k of sorted keys, where each begins, and every key's bit."""
        byte = keys & U64(255)
        at = (keys & ~U64(255)) | ((U64(1) << U64(k)) + (byte >> U64(8 - k)))
        new = np.ones(len(at), bool)
        new[1:] = at[1:] != at[:-1]
        start = np.flatnonzero(new)
        return at[start], start, ((byte >> U64(7 - k)) & U64(1)).astype(np.float64)

    def upward(self) -> tuple:
        """Columns (context, node, zeros, ones, below) for the contexts one byte shorter than `top`."""
        parts = []
        for (node, zeros, ones, _), (_, log_w) in zip(self.levels[self.top], self.mixed, strict=True):
            up, inverse = np.unique(self._shorter(node), return_inverse=True)
            parts.append((up >> U64(8), up & U64(255), *(np.bincount(inverse, weights=x, minlength=len(up)) for x in (zeros, ones, log_w))))
        return tuple(np.concatenate(c) for c in zip(*parts, strict=True))

    def log10_of(self, strings: np.ndarray, upper: list) -> np.ndarray:
        """log10 probability of each string's last byte; upper: per level above, nearest first, (share, probability of one) by context and node."""
        byte = strings & U64(255)
        near = (strings >> U64(8 * self.depth)).astype(np.int64)
        keys = {self.depth: strings}
        for d in range(self.depth - 1, self.top - 1, -1):
            keys[d] = self._shorter(keys[d + 1])
        out = np.zeros(len(strings))
        for k in range(8):
            at = (U64(1) << U64(k)) + (byte >> U64(8 - k))
            bit = (byte >> U64(7 - k)) & U64(1)
            one = None
            for d in range(self.depth, self.top - 1, -1):
                node, zeros, ones, share = self.levels[d][k]
                key = (keys[d] & ~U64(255)) | at
                p, w = np.full(len(key), 0.5), np.full(len(key), 0.5 if d < self.depth else 1.0)
                if len(node):
                    i = np.minimum(np.searchsorted(node, key), len(node) - 1)
                    hit = node[i] == key
                    i = i[hit]
                    p[hit], w[hit] = (ones[i] + 0.5) / (zeros[i] + ones[i] + 1), share[i]
                one = p if one is None else w * p + (1 - w) * one
            at = at.astype(np.int64)
            for level in upper:
                share, p = level[near if len(level) > 1 else 0, at].T
                one = share * p + (1 - share) * one
            out += np.log10(np.where(bit == 1, one, 1 - one))
        return out


def _upward(depth: int):
    def run(table: pa.Table) -> pa.Table:
        _, unique, total, _ = _add_strings(table)
        cols = _Subtree(unique, total, depth).upward()
        kinds = (pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.float64())
        return pa.table([pa.array(c.astype(k.to_pandas_dtype()), k) for c, k in zip(cols, kinds, strict=True)], names=["context", "node", "zeros", "ones", "below"])

    return run


def upper_levels(rows: list, depth: int) -> list:
    """Tables [context, node] of (share, probability of one) above the shards, the longest context first; unseen nodes are even."""
    n = 256 if depth > 1 else 1
    zeros, ones, below = np.zeros((n, 256)), np.zeros((n, 256)), np.zeros((n, 256))
    for r in rows:  # 255 nodes of 256 contexts at most
        zeros[r["context"], r["node"]], ones[r["context"], r["node"]], below[r["context"], r["node"]] = r["z"], r["o"], r["w"]
    out = []
    while True:
        own = LOG_HALF + log_kt(zeros, ones)
        log_w = np.logaddexp(own, LOG_HALF + below)
        out.append(np.stack([np.exp(own - log_w), (ones + 0.5) / (zeros + ones + 1)], 2))
        if len(zeros) == 1:
            return out
        zeros, ones, below = (x.sum(0, keepdims=True) for x in (zeros, ones, np.where(zeros + ones > 0, log_w, 0)))


def _string_scores(depth: int, upper: list):
    def run(table: pa.Table) -> pa.Table:
        shard = table["shard"][0].as_py()
        lists, unique, total, inverse = _add_strings(table)
        answer, at, rows = _Subtree(unique, total, depth).log10_of(unique, upper)[inverse], 0, []
        for block, x in zip(table["block"].to_pylist(), lists, strict=True):
            rows.append((block, STRINGS, shard, answer[at : at + len(x)].tobytes(), 0, 0))
            at += len(x)
        return _table(rows, REPLY)

    return run


OUT_DDL = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, bits_per_byte double"


def _score(depth: int, log_shards: int, n_train: int, v_train: int):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        b = _Block(left, depth)
        got: dict = {STRINGS: {}, WORDS: {}}
        for kind, shard, payload in zip(right["kind"].to_pylist(), right["shard"].to_pylist(), right["payload"].to_pylist(), strict=True):
            got[kind][shard] = payload
        flat = lambda kind, t: np.concatenate([np.frombuffer(p, t) for _, p in sorted(got[kind].items())]) if got[kind] else np.zeros(0, t)
        keys, _, place = b.strings(False)
        value = np.empty(len(keys))
        value[by_shard(keys, depth, log_shards)[0]] = flat(STRINGS, "<f8")
        score = np.bincount(b.owners, weights=value[place], minlength=b.n)
        _, _, place, text = b.word_list(False)
        count = flat(WORDS, "<i8")[place]
        n_train_docs = n_train[1]
        total, distinct = n_train[0] + n_train_docs, v_train + (1 if n_train_docs else 0)
        n_tokens = np.diff(b.bounds) + 1
        base = np.bincount(text, weights=np.log10((count + 1) / (total + distinct + 1)), minlength=b.n)
        base = base + np.log10((n_train_docs + 1) / (total + distinct + 1))
        known = np.bincount(text, weights=count > 0, minlength=b.n).astype(np.int64) + (1 if n_train_docs else 0)
        n_bytes = np.bincount(b.owners, minlength=b.n)
        held = np.array([not x and zlib.crc32(str(i).encode()) % 7 == 2 for i, x in zip(b.ids.tolist(), b.null.tolist(), strict=True)], bool)
        return pa.table(
            {
                "doc_id": id_column(b.ids, b.null),
                "held_out": pa.array(held | b.null, pa.bool_()),
                "n_tokens": pa.array(n_tokens, pa.int64()),
                "n_known": pa.array(known, pa.int64()),
                "train_tokens": pa.array(np.full(b.n, total), pa.int64()),
                "base_score": pa.array(base),
                "score": pa.array(score),
                "bits_per_byte": pa.array(-score / np.log10(2) / np.maximum(n_bytes, 1)),
            }
        )

    return run


def score_texts(docs: DataFrame, depth: int = DEPTH, block_bytes: int = 4_000_000) -> DataFrame:
    """Scores of every document; the model learns from those whose crc32(doc_id as text) mod 7 is not 2."""
    if not 1 <= depth <= MOST_DEPTH:
        raise ValueError(f"depth is 1 to {MOST_DEPTH}")
    _, size = text_size(docs)
    n_blocks = max(1, -(-size // block_bytes))
    log_shards = min(16, next_pow2(math.isqrt(64 * n_blocks)).bit_length() - 1)
    base = blocked(docs, n_blocks)
    learned = docs.where(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(7)) != 2).count()
    asks = materialize(base.groupBy("block").applyInArrow(_ask(depth, log_shards), ASK_DDL), "op8-asks")
    strings = asks.where(F.col("kind") == STRINGS)
    upper = strings.groupBy("shard").applyInArrow(_upward(depth), UPPER_DDL)
    upper = materialize(upper.groupBy("context", "node").agg(F.sum("zeros").alias("z"), F.sum("ones").alias("o"), F.sum("below").alias("w")), "op8-upper")
    replies = strings.groupBy("shard").applyInArrow(_string_scores(depth, upper_levels(upper.collect(), depth)), REPLY_DDL)
    replies = materialize(replies.union(asks.where(F.col("kind") == WORDS).groupBy("shard").applyInArrow(_word_counts, REPLY_DDL)), "op8-replies")
    discard(asks, upper)
    totals = replies.where(F.col("kind") == WORDS).groupBy("shard").agg(F.max("total").alias("n"), F.max("distinct").alias("v")).agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum("v"), F.lit(0))).first()
    return base.groupBy("block").cogroup(replies.groupBy("block")).applyInArrow(_score(depth, log_shards, (int(totals[0]), learned), int(totals[1])), OUT_DDL)


def op8_tree_weighting(spark, sf_dir: str) -> DataFrame:
    return score_texts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
