"""N-gram Jaccard join over parity sketches.

A document's set holds the hashes of its distinct word shingles.  Two sets link when q * |A and B| >= p * |A or B|
(p = 90, q = 100 for 0.9).  For sets of at most U members that link, the symmetric difference has at most
K = floor(2 U (q - p) / (q + p)) members.

* Sizes fall in bands; a set is sketched in its own band and, where a larger partner could be in the next one, there
  too, so that linked sets meet in one band with the same sketch layout.
* A band's sketch has more than K blocks.  Every shingle toggles (XOR) its bits in the block that its hash
  names.  A shingle in one set alone changes one block, so the number of blocks that differ is
  a lower bound of the symmetric difference, and linked sets agree in at least (blocks - K) blocks.  Agreement in empty
  blocks says nothing, and two sets have at most the fewer of their empty blocks in common: a set `needs` at least
  blocks - K - empty agreements.  (A set that needs none, because most of its blocks are empty, sends its empty ones too.)
* Counting agreements.  Every block's contents go to a shard of the contents, which counts the distinct sets that have them; only
  contents of two sets or more come back.  A set with fewer of those than it needs links with nothing and leaves.
* Pigeonhole.  Of two sets that share at least `need` blocks, the rarest blocks but the last need - 1 hold one they share
  (blocks in one global order, by the number of sets, then by name).  Only these K + 1 or fewer make buckets, so passages that many documents share
  make none unless a set is made of them.
* A bucket links its sets to the least of them; the components of these links are candidate clusters.
  A batch sends a bucket once, with its own least set, so no bucket is ever gathered.
* Every cluster is verified with whole sets: one search over bit rows visits each document once and
  compares it with the documents not yet reached, after a test of the Hamming distance of parity sketches.  Large clusters
  are cut in tiles and every pair of tiles is searched, so a task's size is bounded.

Identical sets are collapsed before verification.

Edge cases: null or empty text has the empty set and links with nothing; texts of fewer words than a shingle have the whole
sequence as their one shingle; rows that repeat a doc_id (with its text) count as one document; a null doc_id links with
nothing and has a null component; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netfacility.llm.common import LOWER, U64, chunks, components, discard, id_column, ids_of, materialize, mix, text_buffer, window_hashes, window_owner, word_hashes, word_spans

PLACE = U64(0x5851F42D4C957F2D)
SIG_DDL = "doc_id long, n_shingles long, digest binary, set_id long"
SENT_DDL = "shard int, keys binary, sets binary, needs binary"
BACK_DDL = "shard int, keys binary, sets binary, needs binary, counts binary"
SHARD_DDL = "shard int, keys binary, docs binary"
LINK_DDL = "a long, b long"
KEY_BYTES, SET_BYTES = 5, 6


def shingle_sets(buf: np.ndarray, offsets: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, sorted within it, on end; and the bounds."""
    s, e, b = word_spans(buf, offsets)
    w = word_hashes(LOWER[buf], s, e)
    first, text = window_owner(b, size, len(w))
    h = window_hashes(w, size)[first] if len(first) else np.zeros(0, U64)
    short = np.flatnonzero((np.diff(b) > 0) & (np.diff(b) < size))
    if len(short):
        h = np.concatenate([h, *[window_hashes(w[b[i] : b[i + 1]], int(b[i + 1] - b[i])) for i in short]])
        text = np.concatenate([text, short])
    order = np.argsort(h)
    order = order[np.argsort(text[order].astype(np.uint16 if len(offsets) < 65_536 else np.int64), kind="stable")]
    h, text = h[order], text[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (text[1:] != text[:-1])
    h, text = h[new], text[new]
    return h, np.searchsorted(text, np.arange(len(offsets)))


def _texts(batch) -> tuple:
    ids, null = ids_of(batch.column("doc_id"))
    buf, off = text_buffer(batch.column("text"))
    return ids, null, buf, off


def _digests(h: np.ndarray, bounds: np.ndarray) -> list:
    """A 128-bit digest of each set; None of an empty one."""
    raw, cut = memoryview(h.astype("<u8").tobytes()), (8 * bounds).tolist()
    return [xxhash.xxh3_128_digest(raw[x:y]) if y > x else None for x, y in zip(cut[:-1], cut[1:], strict=True)]


def _set_id(digest: bytes | None) -> int:
    """47 bits of a digest, shifted by one.  Sets that share an id are candidates together, so none is lost."""
    return int.from_bytes(digest[:SET_BYTES], "little") & ~1 if digest else 0


def _signatures(size: int):
    def run(batches):
        for batch in batches:
            ids, null, buf, off = _texts(batch)
            for lo, hi, part, o in chunks(buf, off):
                h, b = shingle_sets(part, o, size)
                digest = _digests(h, b)
                columns = [id_column(ids[lo:hi], null[lo:hi]), pa.array(np.diff(b)), pa.array(digest, pa.binary()), pa.array([_set_id(d) for d in digest], pa.int64())]
                yield pa.record_batch(columns, names=["doc_id", "n_shingles", "digest", "set_id"])

    return run


def band_edges(p: int, q: int, most: int = 1 << 40) -> np.ndarray:
    """Least sizes of the bands."""
    ratio = max(1.5, q / p + 0.1)
    edges = [1]
    while edges[-1] < most:
        edges.append(max(edges[-1] + 1, int(edges[-1] * ratio)))
    return np.array(edges, np.int64)


def band_layout(band: np.ndarray, edges: np.ndarray, p: int, q: int) -> tuple[np.ndarray, np.ndarray]:
    """(K, blocks) of bands."""
    k = 2 * (edges[band + 1] - 1) * (q - p) // (q + p)
    return k, np.where(k == 0, 0, k + 1 + np.maximum(2, k // 2))


def sketch_keys(h: np.ndarray, bounds: np.ndarray, edges: np.ndarray, p: int, q: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(key, text, up, need) of the sketch blocks of every set: 64-bit digests of (band, block, parity bits); up: 1 in the band above its own."""
    n = np.diff(bounds)
    text = np.repeat(np.arange(len(n)), n)
    high = mix(h ^ PLACE) >> U64(32)
    home = np.searchsorted(edges, n, side="right") - 1
    out = []
    for up in (0, 1):
        band = np.maximum(home, 0) + up
        k, blocks = band_layout(band, edges, p, q)
        use = n > 0
        if up:
            use &= q * n >= p * edges[band]
        blocks = np.where(use, blocks, 0)
        base = np.cumsum(blocks) - blocks
        total = int(blocks.sum())
        if not total:
            continue
        mine = blocks[text] > 0
        t = text[mine]
        slot = base[t] + ((high[mine] * blocks[t].astype(U64)) >> U64(32)).astype(np.int64)
        word = np.zeros(total, U64)
        np.bitwise_xor.at(word, slot, h[mine])
        full = np.bincount(slot, minlength=total) > 0
        owner = np.repeat(np.arange(len(n)), blocks)
        empty = np.bincount(owner, weights=~full, minlength=len(n)).astype(np.int64)
        need = np.clip(blocks - k - empty, 0, 65_535)
        send = full | (need == 0)[owner]
        number = np.arange(total) - base[owner]
        where = mix((band[owner].astype(U64) << U64(40)) ^ number.astype(U64))
        owner = owner[send]
        out.append((mix(word[send] ^ where[send]), owner, np.full(len(owner), up, np.int64), need[owner]))
    if not out:
        return np.zeros(0, U64), *[np.zeros(0, np.int64)] * 3
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def _least_by_key(keys: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct keys, the least document of each, and distinct (document, that least one) links."""
    order = np.argsort(keys)
    keys, docs = keys[order], docs[order]
    new = np.ones(len(keys), bool)
    new[1:] = keys[1:] != keys[:-1]
    starts = np.flatnonzero(new)
    least = np.minimum.reduceat(docs, starts) if len(starts) else docs
    lead = least[np.cumsum(new) - 1] if len(starts) else docs
    other = docs != lead
    links = np.stack([docs[other], lead[other]], 1)
    if len(links):
        links = links[np.lexsort((links[:, 1], links[:, 0]))]
        fresh = np.ones(len(links), bool)
        fresh[1:] = (links[1:] != links[:-1]).any(1)
        links = links[fresh]
    return keys[new], least, links


def _narrow(values: np.ndarray, width: int) -> bytes:
    """The low `width` bytes of each value."""
    return np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]).tobytes()


def _widen(data: bytes, width: int) -> np.ndarray:
    out = np.zeros((len(data) // width, 8), np.uint8)
    out[:, :width] = np.frombuffer(data, np.uint8).reshape(-1, width)
    return out.view("<u8").ravel()


def _columns(rows: list[tuple], kinds: str, names: str) -> pa.RecordBatch:
    kind = {"i": pa.int32(), "b": pa.binary()}
    cols = list(zip(*rows, strict=True)) if rows else [[] for _ in kinds]
    return pa.record_batch([pa.array(c, kind[k]) for c, k in zip(cols, kinds, strict=True)], names=names.split())


def _send_keys(size: int, p: int, q: int, log_shards: int, hold: int = 1_500_000):
    """Block contents of every set, by shard: the shard is the key's first bits, the next 40 go along."""
    edges = band_edges(p, q)

    def run(batches):
        keys, sets, needs, seen, held = [], [], [], set(), 0

        def flush():
            nonlocal keys, sets, needs, seen, held
            k, s, n = np.concatenate(keys), np.concatenate(sets), np.concatenate(needs)
            keys, sets, needs, seen, held = [], [], [], set(), 0
            order = np.argsort(k)
            k, s, n = k[order], s[order], n[order].astype("<u2")
            cut = np.searchsorted(k >> U64(64 - log_shards) if log_shards else np.zeros(len(k), U64), np.arange((1 << log_shards) + 1, dtype=U64))
            k = k >> U64(24 - log_shards)
            some = np.flatnonzero(cut[1:] > cut[:-1]).tolist()
            return _columns([(i, _narrow(k[cut[i] : cut[i + 1]], KEY_BYTES), _narrow(s[cut[i] : cut[i + 1]], SET_BYTES), n[cut[i] : cut[i + 1]].tobytes()) for i in some], "ibbb", "shard keys sets needs")

        for batch in batches:
            _, null, buf, off = _texts(batch)
            for lo, _, part, o in chunks(buf, off):
                h, b = shingle_sets(part, o, size)
                name = np.array([_set_id(d) for d in _digests(h, b)], np.int64)
                new = np.zeros(len(name), bool)  # of sets that are equal, this batch sends one
                for i, x in enumerate(name.tolist()):
                    if x not in seen and not null[lo + i]:
                        seen.add(x)
                        new[i] = True
                n = np.diff(b)
                h, b = h[np.repeat(new, n)], np.concatenate([[0], np.cumsum(n[new])])
                k, t, up, need = sketch_keys(h, b, edges, p, q)
                keys.append(k)
                sets.append(name[new][t] | up)
                needs.append(need)
                held += len(k)
                if held >= hold:
                    yield flush()
        if held:
            yield flush()

    return run


def _shared_blocks(log_shards: int):
    """Contents that two sets or more have, with their number, sent on by set."""

    def run(table: pa.Table) -> pa.Table:
        shard = table["shard"][0].as_py()
        key = _widen(b"".join(table["keys"].to_pylist()), KEY_BYTES)
        own = _widen(b"".join(table["sets"].to_pylist()), SET_BYTES)
        need = np.frombuffer(b"".join(table["needs"].to_pylist()), "<u2")
        order = np.lexsort((own, key))
        key, own, need = key[order], own[order], need[order]
        new = np.ones(len(key), bool)
        new[1:] = (key[1:] != key[:-1]) | (own[1:] != own[:-1])
        key, own, need = key[new], own[new], need[new]
        first = np.ones(len(key), bool)
        first[1:] = key[1:] != key[:-1]
        count = np.diff(np.append(np.flatnonzero(first), len(key)))
        count = np.repeat(count, count)
        many = count > 1
        key, own, need, count = key[many] | U64(shard << 40), own[many], need[many], count[many].astype("<u4")
        to = (own >> U64(1)) & U64((1 << log_shards) - 1)
        order = np.argsort(to, kind="stable")
        key, own, need, count = key[order], own[order], need[order], count[order]
        cut = np.searchsorted(to[order], np.arange((1 << log_shards) + 1, dtype=U64))
        rows = []
        for i in np.flatnonzero(cut[1:] > cut[:-1]).tolist():
            at = slice(cut[i], cut[i + 1])
            rows.append((i, key[at].astype("<u8").tobytes(), _narrow(own[at], SET_BYTES), need[at].tobytes(), count[at].tobytes()))
        return pa.Table.from_batches([_columns(rows, "ibbbb", "shard keys sets needs counts")])

    return run


def _rarest(log_shards: int):
    """Buckets of the sets that share as many blocks as they need: their rarest ones, and links that are known already."""

    def run(table: pa.Table) -> pa.Table:
        key = np.frombuffer(b"".join(table["keys"].to_pylist()), "<u8")
        own = _widen(b"".join(table["sets"].to_pylist()), SET_BYTES)
        need = np.frombuffer(b"".join(table["needs"].to_pylist()), "<u2").astype(np.int64)
        count = np.frombuffer(b"".join(table["counts"].to_pylist()), "<u4")
        order = np.lexsort((key, count, own))
        key, own, need = key[order], own[order], need[order]
        first = np.ones(len(own), bool)
        first[1:] = own[1:] != own[:-1]
        starts = np.flatnonzero(first)
        size = np.diff(np.append(starts, len(own)))
        place = np.arange(len(own)) - np.repeat(starts, size)
        least = np.minimum.reduceat(need, starts) if len(starts) else need
        take = place <= np.repeat(size - np.maximum(least, 1), size)
        k, low, links = _least_by_key(key[take], (own[take] & ~U64(1)).astype(np.int64))
        spread = mix(k.copy())
        order = np.argsort(spread)
        k, low = k[order], low[order]
        cut = np.searchsorted(spread[order] >> U64(64 - log_shards) if log_shards else np.zeros(len(k), U64), np.arange((1 << log_shards) + 1, dtype=U64))
        rows = [(i, k[cut[i] : cut[i + 1]].astype("<u8").tobytes(), low[cut[i] : cut[i + 1]].astype("<i8").tobytes()) for i in np.flatnonzero(cut[1:] > cut[:-1]).tolist()]
        for i, at in enumerate(range(0, len(links), 50_000)):  # finished links ride along with any shard
            rows.append(((i * 7 + table["shard"][0].as_py()) % (1 << log_shards), b"", links[at : at + 50_000].astype("<i8").tobytes()))
        return pa.Table.from_batches([_columns(rows, "ibb", "shard keys docs")])

    return run


def _bucket_links(table: pa.Table) -> pa.Table:
    keys, docs, links = [], [], []
    for k, d in zip(table["keys"].to_pylist(), table["docs"].to_pylist(), strict=True):
        if k:
            keys.append(np.frombuffer(k, "<u8"))
            docs.append(np.frombuffer(d, "<i8"))
        else:
            links.append(np.frombuffer(d, "<i8").reshape(-1, 2))
    if keys:
        links.append(_least_by_key(np.concatenate(keys), np.concatenate(docs))[2])
    all_links = np.concatenate(links) if links else np.zeros((0, 2), np.int64)
    return pa.table({"a": pa.array(all_links[:, 0], pa.int64()), "b": pa.array(all_links[:, 1], pa.int64())})


def parity_sketches(every: np.ndarray, row: np.ndarray, m: int, words: int = 16) -> np.ndarray:
    """(m, words) parity bits of the sets: every member toggles one of 64 * words bits."""
    bit = (mix(every ^ PLACE) >> U64(24)) % U64(64 * words)
    odd = np.bincount(row * (64 * words) + bit.astype(np.int64), minlength=m * 64 * words) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view("<u8").reshape(m, words)


def linked_groups(sets: list[np.ndarray], p: int, q: int) -> np.ndarray:
    """For each set the position of the first set of its linked group: exact, whole sets compared."""
    m = len(sets)
    group = np.arange(m)
    if m < 2:
        return group
    sizes = np.array([len(s) for s in sets], np.int64)
    every = np.concatenate(sets)
    row = np.repeat(np.arange(m), sizes)
    unique, inverse, counts = np.unique(every, return_inverse=True, return_counts=True)
    shared = np.flatnonzero(counts > 1)
    column = np.full(len(unique), -1, np.int64)
    column[shared] = np.arange(len(shared))
    col = column[inverse]
    row, col = row[col >= 0], col[col >= 0]
    width = max(1, -(-len(shared) // 64))
    bits = np.zeros(m * width, U64)
    np.bitwise_or.at(bits, row * width + col // 64, U64(1) << (col % 64).astype(U64))
    bits = bits.reshape(m, width)
    sketch = parity_sketches(every, np.repeat(np.arange(m), sizes), m) if width > 32 else None
    open_ = np.arange(m)
    while len(open_):
        seed, open_ = open_[0], open_[1:]
        todo = [seed]
        while todo and len(open_):
            x = todo.pop()
            near = (q * sizes[open_] >= p * sizes[x]) & (p * sizes[open_] <= q * sizes[x])
            at = np.flatnonzero(near)
            if sketch is not None:  # the Hamming distance of parity sketches is at most the symmetric difference
                apart = np.bitwise_count(sketch[open_[at]] ^ sketch[x]).sum(1, dtype=np.int64)
                at = at[(q + p) * apart <= (q - p) * (sizes[open_[at]] + sizes[x])]
            hit = np.zeros(len(open_), bool)
            step = max(1, 4_000_000 // width)
            for lo in range(0, len(at), step):
                part = at[lo : lo + step]
                both = np.bitwise_count(bits[open_[part]] & bits[x]).sum(1, dtype=np.int64)
                hit[part] = q * both >= p * (sizes[open_[part]] + sizes[x] - both)
            found = open_[hit]
            group[found] = seed
            todo += found.tolist()
            open_ = open_[~hit]
    return group


def _verify(size: int, p: int, q: int):
    def run(table: pa.Table) -> pa.Table:
        ids, _, buf, off = _texts(table)
        h_all, b_all, base = [], [np.zeros(1, np.int64)], 0
        for _, _, part, o in chunks(buf, off):
            h, b = shingle_sets(part, o, size)
            h_all.append(h)
            b_all.append(b[1:] + base)
            base += len(h)
        h, b = np.concatenate(h_all) if h_all else np.zeros(0, U64), np.concatenate(b_all)
        place = np.stack([np.asarray(table[c].combine_chunks()).astype(np.int64) for c in ("cluster", "tile", "other")], 1)
        order = np.lexsort((ids, place[:, 2], place[:, 1], place[:, 0]))
        changed = np.flatnonzero((place[order][1:] != place[order][:-1]).any(1)) + 1
        left, right = [], []
        for rows in np.split(order, changed):
            group = linked_groups([h[b[i] : b[i + 1]] for i in rows], p, q)
            own = ids[rows]
            other = own != own[group]
            left.append(own[other])
            right.append(own[group][other])
        cat = lambda x: np.concatenate(x) if x else np.zeros(0, np.int64)
        return pa.table({"a": pa.array(cat(left), pa.int64()), "b": pa.array(cat(right), pa.int64())})

    return run


def jaccard_components(docs: DataFrame, shingle: int = 3, p: int = 90, q: int = 100, tile_shingles: int = 1_000_000, tile_docs: int = 4096) -> DataFrame:
    """doc_id, n_shingles, component_id of every document: components of the links q * |A and B| >= p * |A or B|."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    sig = materialize(texts.mapInArrow(_signatures(shingle), SIG_DDL), "op7-signatures")
    total = int(sig.agg(F.coalesce(F.sum("n_shingles"), F.lit(0))).first()[0])
    log_shards = min(24, max(0, total // 1_000_000).bit_length())
    sent = texts.mapInArrow(_send_keys(shingle, p, q, log_shards), SENT_DDL)
    back = sent.groupBy("shard").applyInArrow(_shared_blocks(log_shards), BACK_DDL)
    buckets = back.groupBy("shard").applyInArrow(_rarest(log_shards), SHARD_DDL)
    candidates = components(buckets.groupBy("shard").applyInArrow(_bucket_links, LINK_DDL), "op7-candidates")

    real = sig.where(F.col("doc_id").isNotNull() & F.col("digest").isNotNull())
    kinds = real.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n"), F.first("set_id").alias("set_id"))
    members = kinds.join(candidates, F.col("set_id") == F.col("id")).groupBy("rep", F.col("component").alias("cluster")).agg(F.sum("n").alias("n"))
    sizes = members.groupBy("cluster").agg(F.count(F.lit(1)).alias("m"), F.sum("n").alias("n_all")).where("m > 1")
    tiles = F.greatest(F.ceil(F.col("n_all") / tile_shingles), F.ceil(F.col("m") / tile_docs)).cast("int")
    members = members.join(sizes.select("cluster", tiles.alias("tiles")), "cluster")
    own = F.pmod(F.xxhash64("rep"), F.col("tiles")).cast("int")
    members = members.withColumn("own", own).withColumn("with", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    members = members.select("rep", "cluster", "n", F.least("own", "with").alias("tile"), F.greatest("own", "with").alias("other"))
    members = materialize(members, "op7-members")
    bundles = max(1, int(members.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]) // 500_000)
    members = members.withColumn("bundle", F.pmod(F.xxhash64("cluster", "tile", "other"), F.lit(bundles)).cast("int"))
    # a shuffle join at every size: the members grow with the input, and so would a broadcast of them
    joined = texts.join(members.hint("merge"), F.col("doc_id") == F.col("rep")).select("bundle", "cluster", "tile", "other", "doc_id", "text")
    links = components(joined.groupBy("bundle").applyInArrow(_verify(shingle, p, q), LINK_DDL), "op7-links")
    final = kinds.select("digest", "rep").join(links, F.col("rep") == F.col("id"), "left").select("digest", F.coalesce("component", "rep").alias("least"))
    out = sig.join(final, "digest", "left").select("doc_id", "n_shingles", F.coalesce("least", "doc_id").alias("component_id"))
    return out


def keep_one_of_each(docs: DataFrame, shingle: int = 5, p: int = 80, q: int = 100) -> DataFrame:
    """The rows of `docs` with one document of each group of linked ones (the least doc_id); columns as they came.

    Documents without words link with nothing and stay, rows with a null doc_id too; of rows that repeat a doc_id one stays.
    """
    groups = jaccard_components(docs.select("doc_id", "text"), shingle, p, q)
    stay = groups.where("doc_id = component_id").select(F.col("doc_id").alias("_stays")).distinct()
    one = Window.partitionBy("doc_id").orderBy(F.xxhash64("text"))
    kept = docs.join(stay, docs["doc_id"].cast("long") == F.col("_stays"), "left_semi")
    kept = kept.withColumn("_copy", F.row_number().over(one)).where("_copy = 1").drop("_copy")
    return kept.unionByName(docs.where(F.col("doc_id").isNull()))


def op7_parity_join(spark, sf_dir: str) -> DataFrame:
    return jaccard_components(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP7_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words
  FROM documents
), s AS (
  SELECT doc_id, list_distinct(CASE WHEN len(words) = 0 THEN [] WHEN len(words) < 3 THEN [array_to_string(words, ' ')]
    ELSE list_transform(generate_series(1, len(words) - 2), lambda i: words[i] || ' ' || words[i + 1] || ' ' || words[i + 2]) END) AS sh
  FROM w
), e AS (SELECT doc_id, len(sh) AS n, unnest(sh) AS x FROM s
), pairs AS (
  SELECT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb, count(*) AS n_both
  FROM e a JOIN e b ON a.x = b.x AND a.doc_id < b.doc_id AND 10 * least(a.n, b.n) >= 9 * greatest(a.n, b.n)
  GROUP BY 1, 2, 3, 4
), links AS (
  SELECT a, b FROM pairs WHERE 100 * n_both >= 90 * (na + nb - n_both)
), arcs AS (SELECT a AS u, b AS v FROM links UNION ALL SELECT b, a FROM links
), reach AS (
  SELECT doc_id AS id, doc_id AS r FROM s
  UNION
  SELECT arcs.v, reach.r FROM reach JOIN arcs ON arcs.u = reach.id WHERE reach.r < arcs.v
)
SELECT s.doc_id, CAST(len(sh) AS BIGINT) AS n_shingles, min(r) AS component_id
FROM s JOIN reach ON reach.id = s.doc_id GROUP BY s.doc_id, sh
"""
