"""SentencePiece BPE encoding by vectorised merge rounds, and decoding.

A model of the BPE type with the identity normaliser, byte fallback and no piece that holds a space mark after
another character.  Then no merge crosses the start of a word (a run of space marks and what follows it), and
every distinct word is encoded once, many words together:

* flat arrays hold the symbols of all words on end;
* each round looks up the rank of every adjacent pair, takes the least rank in each word (segmented minimum), and
  merges its leftmost place in every word at once;
* where no vocabulary piece that a merge could go on to has a better rank than the piece merged, all of its places in the word go
  at once (left to right, non-overlapping), which is what one-at-a-time order gives as well;
* arrays are compacted, and words without a mergeable pair leave; rounds end when none is left;
* words are cut first between characters that stand side by side in no piece, which no merge can join.  What is still longer than
  LONG keeps its touched pairs in a heap instead of looking at all of them every round.

Unknown characters fall back to their bytes; the vocabulary is read from the model file, never trained.

Edge cases: null or empty text has no ids and decodes to the empty string; words of any length go through the same
rounds; repeated rows repeat; extra columns are ignored (pipeline: kept); an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import heapq
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import LongType, StringType, StructField, StructType

from netfacility.llm.common import id_column, ids_of, in_sorted

SPACE = "▁"
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6  # fixed values: piece types of the model file
NONE = np.int64(1 << 40)
LONG = 1500  # characters of a word without a cut from which a heap is faster than rounds


def _varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        b = data[at]
        at += 1
        value |= (b & 127) << shift
        shift += 7
        if b < 128:
            return value, at


def _fields(data: bytes):
    """(number, value) of a protocol-buffer message."""
    at = 0
    while at < len(data):
        key, at = _varint(data, at)
        kind = key & 7
        if kind == 0:
            value, at = _varint(data, at)
        elif kind == 2:
            n, at = _varint(data, at)
            value, at = data[at : at + n], at + n
        else:
            n = 8 if kind == 1 else 4
            value, at = data[at : at + n], at + n
        yield key >> 3, value


class PieceModel:
    """Vocabulary and merge table of a BPE model file."""

    def __init__(self, path: str):
        self.pieces, kinds, scores = [], [], []
        self.dummy_prefix, self.unk = True, 0
        with open(path, "rb") as f:
            data = f.read()
        for number, value in _fields(data):
            if number == 1:
                own = dict(_fields(value))
                self.pieces.append(own[1].decode())
                scores.append(np.frombuffer(own[2], "<f4")[0] if 2 in own else np.float32(0))
                kinds.append(own.get(3, NORMAL))
            elif number == 3:
                spec = dict(_fields(value))
                self.dummy_prefix = bool(spec.get(3, 1))
                if spec.get(1) != b"identity" or spec.get(2) or spec.get(4, 1):
                    raise ValueError("only the identity normaliser that keeps white space is supported")
        self.kinds = np.array(kinds)
        if (self.kinds == USER).any() or (self.kinds == UNUSED).any():
            raise ValueError("user-defined and unused pieces are not supported")
        normal = [i for i, k in enumerate(kinds) if k == NORMAL]
        if any(re.search(f"[^{SPACE}]{SPACE}", self.pieces[i]) for i in normal):
            raise ValueError("a piece crosses the start of a word")
        self.index = {self.pieces[i]: i for i in normal}
        self.bytes = {int(self.pieces[i][1:-1], 16): i for i, k in enumerate(kinds) if k == BYTE}
        self.unk = next(i for i, k in enumerate(kinds) if k == UNKNOWN)
        # rank: better scores first; equal scores share a rank, so that the leftmost of them wins
        _, inverse = np.unique(-np.array(scores, np.float64), return_inverse=True)
        self.rank = inverse.astype(np.int64)
        left, right, made = [], [], []
        unsafe = np.zeros(len(kinds), bool)
        for i in normal:
            p = self.pieces[i]
            for c in range(1, len(p)):
                a, b = self.index.get(p[:c]), self.index.get(p[c:])
                for part in (a, b):
                    if part is not None and self.rank[i] <= self.rank[part]:
                        unsafe[part] = True
                # a character outside the vocabulary can still be half of a merge; it has a symbol of its own
                left.append(a if a is not None else p[:c])
                right.append(b if b is not None else p[c:])
                made.append(i)
        chars = sorted({x for x in left + right if isinstance(x, str) and len(x) == 1})
        self.extra = {c: len(kinds) + j for j, c in enumerate(chars)}
        code = lambda x: x if not isinstance(x, str) else self.extra.get(x, -1)
        pairs = {(code(a) << 32) | code(b): m for a, b, m in zip(left, right, made, strict=True) if code(a) >= 0 and code(b) >= 0}
        keys = np.array(sorted(pairs), np.int64)
        self.keys, self.made = keys, np.array([pairs[k] for k in keys.tolist()], np.int64)
        self.safe = ~unsafe
        base = len(kinds) + len(self.extra)
        self.char_symbol = np.arange(base, base + 0x110000)
        for p, i in [*self.index.items(), *self.extra.items()]:
            if len(p) == 1:
                self.char_symbol[ord(p)] = i
        size = 1 << int(np.ceil(np.log2(max(4, len(keys) * 4))))
        self._table(size)
        self.beside = np.unique(np.array([ord(x) << 21 | ord(y) for i in normal for x, y in zip(self.pieces[i], self.pieces[i][1:], strict=False)], np.int64))
        self.text_of = [b""] * len(kinds)
        for i, k in enumerate(kinds):
            self.text_of[i] = bytes([int(self.pieces[i][1:-1], 16)]) if k == BYTE else b"" if k == CONTROL else " ⁇ ".encode() if k == UNKNOWN else self.pieces[i].replace(SPACE, " ").encode()

    def _table(self, size: int) -> None:
        """An open-addressing table of the pairs, probed for whole arrays at a time."""
        self.mask = size - 1
        self.slot_key, self.slot_made = np.full(size, -1, np.int64), np.full(size, -1, np.int64)
        todo, at = np.arange(len(self.keys)), self._slot(self.keys)
        while len(todo):
            free = self.slot_key[at] < 0
            _, first = np.unique(at[free], return_index=True)
            won = np.flatnonzero(free)[first]
            self.slot_key[at[won]], self.slot_made[at[won]] = self.keys[todo[won]], self.made[todo[won]]
            lost = np.ones(len(todo), bool)
            lost[won] = False
            todo, at = todo[lost], (at[lost] + 1) & self.mask

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        h = keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return (h >> np.uint64(40)).astype(np.int64) & self.mask

    def merged(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The piece that each pair makes, or -1."""
        keys = (left << 32) | right
        out = np.full(len(keys), -1, np.int64)
        todo, at = np.arange(len(keys)), self._slot(keys)
        while len(todo):
            found = self.slot_key[at]
            hit = found == keys[todo]
            out[todo[hit]] = self.slot_made[at[hit]]
            on = ~hit & (found >= 0)
            todo, at = todo[on], (at[on] + 1) & self.mask
        return out

    # -- encoding
    def encode_words(self, words: list[str]) -> list[list[int]]:
        """Ids of each word (space marks already in place)."""
        n = len(words)
        if not n:
            return []
        chars = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
        sym = self.char_symbol[chars]
        word = np.repeat(np.arange(n), [len(w) for w in words])
        at = np.arange(len(sym))
        owner = word
        first = np.ones(len(sym), bool)  # of a word, or behind a place that no merge can cross
        first[1:] = (word[1:] != word[:-1]) | ~in_sorted(self.beside, chars[:-1] << 21 | chars[1:])
        word = np.cumsum(first) - 1
        size = np.bincount(word)
        long = size[word] > LONG
        done_sym, done_word, done_at = [], [], []
        if long.any():
            for part in np.split(np.flatnonzero(long), np.flatnonzero(np.diff(word[long])) + 1):
                got_sym, got_at = self._merge_long(sym[part])
                done_sym.append(got_sym)
                done_at.append(part[got_at])
                done_word.append(owner[part[got_at]])
            sym, word, at = sym[~long], word[~long], at[~long]
        pair = None
        while len(sym):
            if pair is None:
                pair = self._pairs(sym, word)
            rank = np.where(pair >= 0, self.rank[pair], NONE)
            new = np.empty(len(word), bool)
            new[0], new[1:] = True, word[1:] != word[:-1]
            starts = np.flatnonzero(new)
            best = np.minimum.reduceat(rank, starts)
            seg = np.cumsum(new) - 1
            live = best < NONE
            if not live.all():
                out = ~live[seg]
                done_sym.append(sym[out])
                done_word.append(owner[at[out]])
                done_at.append(at[out])
                keep = ~out
                sym, word, at, pair, rank, seg = sym[keep], word[keep], at[keep], pair[keep], rank[keep], seg[keep]
                if not len(sym):
                    break
            hit = np.flatnonzero(rank == best[seg])
            own = seg[hit]
            lead = np.ones(len(hit), bool)
            lead[1:] = own[1:] != own[:-1]
            # all places of the leftmost best pair, if that is safe; of overlapping ones every other, from the left
            leader = hit[lead][np.cumsum(lead) - 1]
            same = (pair[hit] == pair[leader]) & (sym[hit] == sym[leader]) & (lead | self.safe[pair[hit]])
            hit = hit[same]
            run = np.ones(len(hit), bool)
            run[1:] = hit[1:] != hit[:-1] + 1
            begin = hit[run][np.cumsum(run) - 1]
            hit = hit[(hit - begin) % 2 == 0]
            sym[hit] = pair[hit]
            keep = np.ones(len(sym), bool)
            keep[hit + 1] = False
            # only pairs beside a merge change
            touched = np.zeros(len(sym), bool)
            touched[hit] = True
            touched[np.maximum(hit - 1, 0)] = True
            sym, word, at, pair, touched = sym[keep], word[keep], at[keep], pair[keep], touched[keep]
            # the symbol left of a merge may have been dropped itself; look again at whoever stands there now
            touched[:-1] |= touched[1:]
            spots = np.flatnonzero(touched)
            pair[spots] = self._pairs_at(sym, word, spots)
        sym, word, at = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (done_sym, done_word, done_at))
        order = np.argsort(at, kind="stable")
        sym, word = sym[order], word[order]
        ids: list[list[int]] = [[] for _ in range(n)]
        cut = np.searchsorted(word, np.arange(n + 1)).tolist()
        flat = sym.tolist()
        plain = np.ones(n, bool)
        plain[word[sym >= len(self.kinds)]] = False
        for i, ok in enumerate(plain.tolist()):
            part = flat[cut[i] : cut[i + 1]]
            ids[i] = part if ok else [x for s in part for x in self._fallback(s)]
        return ids

    def _merge_long(self, sym: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Symbols of one long word and where they begin: the leftmost least pair, again and again, from a heap of touched pairs."""
        made = self.__dict__.setdefault("made_of", dict(zip(self.keys.tolist(), self.made.tolist(), strict=True)))
        n = len(sym)
        pair = self._pairs(sym, np.zeros(n, np.int64))
        spots = np.flatnonzero(pair >= 0)
        heap = list(zip(self.rank[pair[spots]].tolist(), spots.tolist(), sym[spots].tolist(), sym[spots + 1].tolist(), strict=True))
        heapq.heapify(heap)
        own, after, before, rank = sym.tolist(), list(range(1, n + 1)), list(range(-1, n - 1)), self.rank
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i]
            if own[i] != a or j >= n or own[j] != b:
                continue
            own[i], own[j], after[i] = made[a << 32 | b], -1, after[j]
            if after[j] < n:
                before[after[j]] = i
            for left in (before[i], i):
                right = after[left] if left >= 0 else n
                if right < n and (new := made.get(own[left] << 32 | own[right])) is not None:
                    heapq.heappush(heap, (int(rank[new]), left, own[left], own[right]))
        out = np.array(own, np.int64)
        at = np.flatnonzero(out >= 0)
        return out[at], at

    def _fallback(self, s: int) -> list[int]:
        if s < len(self.kinds):
            return [s]
        base = len(self.kinds) + len(self.extra)
        char = chr(s - base) if s >= base else next(c for c, j in self.extra.items() if j == s)
        if not self.bytes:
            return [self.unk]
        return [self.bytes[b] for b in char.encode("utf-8", "replace")]

    def _pairs(self, sym: np.ndarray, word: np.ndarray) -> np.ndarray:
        pair = np.full(len(sym), -1, np.int64)
        if len(sym) > 1:
            inside = np.flatnonzero(word[1:] == word[:-1])
            pair[inside] = self.merged(sym[inside], sym[inside + 1])
        return pair

    def _pairs_at(self, sym: np.ndarray, word: np.ndarray, spots: np.ndarray) -> np.ndarray:
        pair = np.full(len(spots), -1, np.int64)
        ok = spots + 1 < len(sym)
        ok[ok] = word[spots[ok]] == word[spots[ok] + 1]
        pair[ok] = self.merged(sym[spots[ok]], sym[spots[ok] + 1])
        return pair

    # -- decoding
    def decode(self, ids: list[int]) -> str:
        """Text of ids: pieces on end, bytes joined to characters, the leading space mark dropped."""
        out = b"".join([self.text_of[i] for i in ids])
        return self.finish(out, ids[0] if ids else None)

    def finish(self, raw: bytes, first: int | None) -> str:
        if self.dummy_prefix and first is not None and raw[:1] == b" " and self.kinds[first] == NORMAL:
            raw = raw[1:]
        return decode_utf8(raw)


def decode_utf8(raw: bytes) -> str:
    """UTF-8 with one replacement character for every byte that is not part of a valid character."""
    try:
        return raw.decode()
    except UnicodeDecodeError:
        out, at = [], 0
        while at < len(raw):
            try:
                out.append(raw[at:].decode())
                break
            except UnicodeDecodeError as e:
                out.append(raw[at : at + e.start].decode())
                out.append("�")
                at += e.start + 1
        return "".join(out)


_MODELS: dict[str, PieceModel] = {}
_CUT = re.compile(f"(?<=[^{SPACE}])(?={SPACE})")
MEMO_WORDS = 300_000


def load_model(path: str) -> PieceModel:
    if path not in _MODELS:
        _MODELS[path] = PieceModel(path)
        _MODELS[path].memo = {}
    return _MODELS[path]


def words_of(text: str, dummy_prefix: bool = True) -> list[str]:
    """The text with space marks, cut before every run of them."""
    if not text:
        return []
    text = text.replace(" ", SPACE)
    if dummy_prefix:
        text = SPACE + text
    if SPACE + SPACE not in text:
        first, *rest = text.split(SPACE)
        return ([first] if first else []) + [SPACE + w for w in rest]
    return _CUT.split(text)


def encode_texts(texts: list[str], model: PieceModel) -> list[list[tuple[str, int, bytes]]]:
    """For each text its words' (ids joined by commas, how many, decoded bytes), each distinct word encoded once."""
    memo = model.memo
    if len(memo) > MEMO_WORDS:
        memo.clear()
    cut = [words_of(t, model.dummy_prefix) for t in texts]
    fresh: set = set()
    for ws in cut:
        fresh.update(set(ws).difference(memo))
    new = list(fresh)
    text_of = model.text_of
    for lo in range(0, len(new), 20_000):
        part = new[lo : lo + 20_000]
        for w, ids in zip(part, model.encode_words(part), strict=True):
            memo[w] = (",".join(map(str, ids)), len(ids), b"".join([text_of[i] for i in ids]), ids[0])
    get = memo.__getitem__
    return [list(map(get, ws)) for ws in cut]


def _batches(path: str, keep: list[str] | None):
    def run(batches):
        model = load_model(path)
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                piece = batch.slice(lo, 512)
                texts = [t or "" for t in piece.column("text").to_pylist()]
                n, ids_hash, text_hash = [], [], []
                for words in encode_texts(texts, model):
                    n.append(sum([w[1] for w in words]))
                    ids_hash.append(hashlib.sha256(",".join([w[0] for w in words]).encode()).hexdigest())
                    text = model.finish(b"".join([w[2] for w in words]), words[0][3] if words else None)
                    text_hash.append(hashlib.sha256(text.encode()).hexdigest())
                digest = [pa.array(n, pa.int64()), pa.array(ids_hash, pa.string()), pa.array(text_hash, pa.string())]
                if keep is None:
                    ids, null = ids_of(piece.column("doc_id"))
                    yield pa.record_batch([id_column(ids, null), *digest], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])
                else:
                    own = [piece.column(i) for i in range(piece.num_columns)]
                    yield pa.record_batch([*own, *digest], names=[*keep, "n_tokens", "ids_sha256", "decoded_sha256"])

    return run


def encode_and_decode(docs: DataFrame, model_path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every document."""
    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"))
    return rows.mapInArrow(_batches(model_path, None), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_ids(docs: DataFrame, model_path: str) -> DataFrame:
    """doc_id and the token ids themselves (array<int>), for writing a tokenized corpus."""

    def run(batches):
        model = load_model(model_path)
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                piece = batch.slice(lo, 512)
                got = encode_texts([t or "" for t in piece.column("text").to_pylist()], model)
                flat = [[int(x) for w in ws for x in w[0].split(",")] for ws in got]
                ids, null = ids_of(piece.column("doc_id"))
                yield pa.record_batch([id_column(ids, null), pa.array(flat, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, ids array<int>")


def op10_pieces(spark, sf_dir: str) -> DataFrame:
    from netfacility import _tokenizer_assets

    return encode_and_decode(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("piece_bpe_32k.model"))


def add_pieces(docs: DataFrame, model_path: str) -> DataFrame:
    """`docs` with n_tokens, ids_sha256 and decoded_sha256 in place of columns of these names, if any."""
    added = ["n_tokens", "ids_sha256", "decoded_sha256"]
    docs = docs.drop(*added)
    schema = StructType([*docs.schema.fields, StructField("n_tokens", LongType()), StructField("ids_sha256", StringType()), StructField("decoded_sha256", StringType())])
    return docs.mapInArrow(_batches(model_path, docs.columns), schema)
