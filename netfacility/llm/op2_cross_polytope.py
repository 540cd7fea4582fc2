"""Near-duplicate vectors by cross-polytope hashing.

A hash value is the signed coordinate that is largest after a pseudo-random rotation: three rounds of random signs and a
fast Hadamard transform (vectors padded to a power of two).  `depth` values make a bucket, `tables` independent rounds
make the index, and every vector also stands in the buckets that it nearly fell in: the alternatives, over all values of a
bucket, that lose the least (multiprobe, on both sides).  Depth grows with the logarithm of the number of vectors, so that buckets
stay small for unrelated vectors.

Candidates are verified by cosine in double precision inside their bucket, all rows of a bucket against all at once; pairs
are counted where they first meet (the least bucket that both stand in), so that a pair is counted once and never leaves the
bucket as a row.  A bucket sends out per-vector link counts and a spanning forest of its links.  Buckets above `tile` rows are cut and every pair
of tiles is compared, which bounds a task.  Equal vectors are collapsed first and counted by multiplicity.

Edge cases: vectors that are null, zero, or hold null or non-finite components link with nothing, and
vectors only meet vectors of their own length; rows that repeat a vec_id are one node (different vectors under it are all its own, so links add up) and give equal rows; extra columns are ignored; an empty table gives an empty result; a null vec_id is returned with no links.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType

from netfacility.llm.common import U64, _flat, components, materialize, mix, next_pow2

COSINE = 0.95
SLOT_DDL = "rep long, slot long, vector binary, slots binary"  # a row has either a slot, or the vector and all its slots
PART_DDL = "kind int, a long, b long, n long"


def hadamard(x: np.ndarray) -> np.ndarray:
    """Walsh-Hadamard transform of every row (length a power of two), scaled to keep norms."""
    n, d = x.shape
    h = 1
    while h < d:
        y = x.reshape(n, d // (2 * h), 2, h)
        x = np.concatenate([y[:, :, :1] + y[:, :, 1:], y[:, :, :1] - y[:, :, 1:]], axis=2).reshape(n, d)
        h *= 2
    return x / math.sqrt(d)


def rotate(x: np.ndarray, seed: int) -> np.ndarray:
    signs = np.random.default_rng(seed).integers(0, 2, size=(3, x.shape[1])) * 2.0 - 1
    for s in signs:
        x = hadamard(x * s)
    return x


def slots_of(x: np.ndarray, depth: int, tables: int, probes: int, seed: int = 7919) -> np.ndarray:
    """The buckets of every unit vector: (rows, tables * (1 + probes)) 64-bit names."""
    n, dim = x.shape
    wide = next_pow2(dim)
    x = np.concatenate([x, np.zeros((n, wide - dim))], axis=1) if wide > dim else x
    out = []
    rows = np.arange(n)
    for t in range(tables):
        best, losses, others = [], [], []
        for k in range(depth):
            y = rotate(x, seed + 1000 * t + k)
            both = np.concatenate([y, -y], axis=1)
            near = min(probes + 1, both.shape[1])
            top = np.argpartition(-both, near - 1, axis=1)[:, :near]
            value = both[rows[:, None], top]
            order = np.argsort(-value, axis=1)
            top, value = np.take_along_axis(top, order, 1), np.take_along_axis(value, order, 1)
            best.append(top[:, 0])
            losses.append((value[:, :1] - value[:, 1:]) ** 2)
            others.append(top[:, 1:])
        name = np.full(n, t + 1, U64)
        parts = []
        for k in range(depth):
            parts.append(mix(best[k].astype(U64) + U64(1 << 20) * U64(k + 1)))
            name = name + parts[-1] * U64(2 * k + 3)
        out.append(mix(name))
        if probes:
            loss, other = np.concatenate(losses, 1), np.concatenate(others, 1)
            place = np.repeat(np.arange(depth), others[0].shape[1])
            for col in np.argsort(loss, axis=1)[:, :probes].T:
                k = place[col]
                old = np.stack(parts)[k, rows]
                new = mix(other[rows, col].astype(U64) + U64(1 << 20) * (k + 1).astype(U64))
                out.append(mix(name + (new - old) * (2 * k + 3).astype(U64)))
    return np.stack(out, 1)


def _matrix(column, width: int) -> np.ndarray:
    return np.asarray(_flat(_flat(column).flatten())).astype(np.float64).reshape(-1, width) if len(column) else np.zeros((0, width))


def _index(depth_of_all: int, tables: int, probes: int):
    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            lengths = np.asarray(_flat(batch.column("dim")))
            for dim in np.unique(lengths):
                own = batch.filter(pa.array(lengths == dim))
                x = _matrix(own.column("vector"), int(dim))
                norm = np.linalg.norm(x / np.abs(x).max(1, keepdims=True), axis=1, keepdims=True) * np.abs(x).max(1, keepdims=True)
                x = x / norm
                names = slots_of(x, depth_of_all, tables, probes) + U64(dim) * U64(0x9E3779B97F4A7C15)
                rep = np.asarray(_flat(own.column("rep")))
                names = np.sort(names, axis=1)
                vec = [row.tobytes() for row in x]
                every = [row.tobytes() for row in names]
                none = lambda k, kind: pa.nulls(k, kind)
                yield pa.record_batch([pa.array(rep), none(len(rep), pa.int64()), pa.array(vec, pa.binary()), pa.array(every, pa.binary())], names=["rep", "slot", "vector", "slots"])
                new = np.ones(names.shape, bool)
                new[:, 1:] = names[:, 1:] != names[:, :-1]
                who = np.repeat(rep, names.shape[1]).reshape(names.shape)[new]
                yield pa.record_batch([pa.array(who), pa.array(names[new].astype(np.int64)), none(len(who), pa.binary()), none(len(who), pa.binary())], names=["rep", "slot", "vector", "slots"])

    return run


def _compare(cosine: float):
    """All buckets (or pairs of tiles) that one task holds: link counts and spanning links."""

    def run(table: pa.Table) -> pa.Table:
        slot, tile, other, own = (np.asarray(_flat(table[c])).astype(np.int64) for c in ("slot", "tile", "other", "own"))
        rep, same = np.asarray(_flat(table["rep"])), np.asarray(_flat(table["n_same"]))
        vectors, names = table["vector"].combine_chunks(), table["slots"].combine_chunks()
        order = np.lexsort((rep, other, tile, slot))
        s, a, b = slot[order], tile[order], other[order]
        cut = np.flatnonzero((s[1:] != s[:-1]) | (a[1:] != a[:-1]) | (b[1:] != b[:-1])) + 1
        counts: dict[int, int] = {}
        left, right = [], []
        for rows in np.split(order, cut):
            if len(rows) < 2:
                continue
            take = pa.array(rows)
            x = np.frombuffer(b"".join(vectors.take(take).to_pylist()), np.float64).reshape(len(rows), -1)
            n = np.frombuffer(b"".join(names.take(take).to_pylist()), U64).reshape(len(rows), -1)
            here = U64(int(slot[rows[0]]) & (2**64 - 1))
            before = n < here
            crossing = tile[rows[0]] != other[rows[0]]
            mine = own[rows]
            reach = np.arange(len(rows))
            total = np.zeros(len(rows), np.int64)
            for lo in range(0, len(rows), 512):
                sim = x[lo : lo + 512] @ x.T
                i, j = np.nonzero(sim >= cosine)
                i = i + lo
                ok = i < j
                if crossing:
                    ok &= mine[i] != mine[j]
                i, j = i[ok], j[ok]
                first = np.ones(len(i), bool)
                for p in range(0, len(i), 4096):  # has the pair met in an earlier bucket?
                    u, v = i[p : p + 4096], j[p : p + 4096]
                    nu, nv = np.where(before[u], n[u], U64(0)), np.where(before[v], n[v], U64(0))
                    met = np.zeros(len(u), bool)
                    for c in range(nu.shape[1]):
                        k = nu[:, c]
                        met |= (k > 0) & (nv == k[:, None]).any(1)
                    first[p : p + 4096] = ~met
                np.add.at(total, i[first], same[rows[j[first]]])
                np.add.at(total, j[first], same[rows[i[first]]])
                for u, v in zip(i[first].tolist(), j[first].tolist(), strict=True):
                    while reach[u] != u:
                        reach[u] = reach[reach[u]]
                        u = reach[u]
                    while reach[v] != v:
                        reach[v] = reach[reach[v]]
                        v = reach[v]
                    if u != v:
                        left.append(int(rep[rows[v]]))
                        right.append(int(rep[rows[u]]))
                        reach[v] = u
            for r, t in zip(rep[rows].tolist(), total.tolist(), strict=True):
                if t:
                    counts[r] = counts.get(r, 0) + t
        kinds = [0] * len(counts) + [1] * len(left)
        return pa.table({"kind": pa.array(kinds, pa.int32()), "a": pa.array([*counts, *left], pa.int64()), "b": pa.array([*counts, *right], pa.int64()), "n": pa.array([*counts.values(), *[0] * len(left)], pa.int64())})

    return run


def link_vectors(vectors: DataFrame, cosine: float = COSINE, tables: int = 10, probes: int = 3, tile: int = 4096) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row of `vectors` (vec_id, embedding)."""
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast(ArrayType(DoubleType())).alias("v"))
    inf = F.lit(float("inf"))
    sound = F.forall("v", lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < inf)) & F.exists("v", lambda c: c != 0)
    good = rows.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & sound)
    good = good.withColumn("v", F.transform("v", lambda c: c + F.lit(0.0)))  # -0.0 as 0.0, so that equal vectors group
    kinds = good.groupBy("v").agg(F.min("vec_id").alias("low"), F.countDistinct("vec_id").alias("n_same"))
    # distinct vectors get names of their own: an id may stand for several
    kinds = materialize(kinds.select(F.monotonically_increasing_id().alias("rep"), "low", "n_same", F.col("v").alias("vector"), F.size("v").alias("dim")), "op2-kinds")
    n = max(kinds.count(), 2)
    width = next_pow2(int(kinds.agg(F.coalesce(F.max("dim"), F.lit(2))).first()[0]))
    depth = 1  # deep enough that a bucket holds less than half an unrelated row
    while n * (1 + probes) > 0.5 * (2 * max(width, 2)) ** depth:
        depth += 1
    index = kinds.repartition(max(1, min(n // 2000 + 1, 100_000))).mapInArrow(_index(depth, tables, probes), SLOT_DDL)
    index = materialize(index, "op2-index")
    entries = index.where("slot is not null").select("rep", "slot")
    vectors_of = index.where("slot is null").select("rep", "vector", "slots").join(kinds.select("rep", "n_same"), "rep")
    busy = entries.groupBy("slot").agg(F.count(F.lit(1)).alias("m")).where("m > 1")
    copies = int(busy.agg(F.coalesce(F.sum(F.col("m") * F.ceil(F.col("m") / tile)), F.lit(0))).first()[0])
    tasks = max(1, n // 2000, copies // 20_000)  # a bucket of m rows is sent ceil(m / tile) times
    placed = entries.join(busy.select("slot", F.ceil(F.col("m") / tile).cast("int").alias("tiles")), "slot").join(vectors_of, "rep")
    own = F.pmod(F.xxhash64("rep"), F.col("tiles")).cast("int")
    placed = placed.withColumn("own", own).withColumn("with", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    placed = placed.withColumn("tile", F.least("own", "with")).withColumn("other", F.greatest("own", "with"))
    placed = placed.withColumn("task", F.pmod(F.xxhash64("slot", "tile", "other"), F.lit(tasks)).cast("int"))
    # of a bucket's tile pairs, those within one tile are compared once, in the pair (tile, tile)
    found = placed.select("task", "slot", "own", "tile", "other", "rep", "n_same", "vector", "slots").groupBy("task").applyInArrow(_compare(cosine), PART_DDL)
    found = materialize(found, "op2-found")
    links = found.where("kind = 0").groupBy("a").agg(F.sum("n").alias("n"))
    who = good.join(kinds.select(F.col("vector").alias("v"), "rep"), "v").select("vec_id", "rep").distinct()
    # vectors under one id are one node: its links add up, and every component it is in has one name
    joint = who.groupBy("vec_id").agg(F.min("rep").alias("b"), F.count(F.lit(1)).alias("n_vectors")).where("n_vectors > 1")
    several = who.join(joint.select("vec_id", "b"), "vec_id").select(F.col("rep").alias("a"), "b")
    groups = components(found.where("kind = 1").select("a", "b").union(several), "op2-groups")
    per_rep = kinds.select("rep", "low", "n_same").join(links, F.col("rep") == F.col("a"), "left").join(groups, F.col("rep") == F.col("id"), "left")
    per_rep = per_rep.select("rep", "low", (F.coalesce("n", F.lit(0)) + F.col("n_same") - 1).alias("n_links"), F.coalesce("component", "rep").alias("group"))
    lowest = per_rep.groupBy("group").agg(F.min("low").alias("component_id"))
    known = who.join(per_rep.drop("low").join(lowest, "group"), "rep")
    known = known.groupBy(F.col("vec_id").alias("known")).agg(F.sum("n_links").alias("n_links"), F.min("component_id").alias("component_id"))
    out = rows.select("vec_id").join(known, F.col("vec_id") == F.col("known"), "left")
    least = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), least.alias("component_id"), (F.col("vec_id") == least).alias("kept"))


def op2_cross_polytope(spark, sf_dir: str) -> DataFrame:
    return link_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
