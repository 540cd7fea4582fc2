"""Toxicity by maximum-scoring segments of token log-odds.

Training.  Tokens of labelled texts are counted by class; a token's weight is its log-odds ratio with an informative Dirichlet prior (the
prior's shape is the pooled frequency, its size a share of all counts), used where it lies Z standard deviations from zero.  Tokens
without a weight of their own fall back on their first letters, which are weighted the same way.  All other tokens
cost a constant, so that the expected score of ordinary text is negative.

Scoring.  One linear scan finds all maximal-scoring segments of a text: a stack of candidate runs with the
cumulative score at both ends.  Scores are calibrated as extremes: under the token scores of clean texts, the largest of
n positions exceeds s with probability about 1 - exp(-K n exp(-L s)); L solves the moment equation of the token scores, K is
the maximum-likelihood fit on clean texts' best segments.  Segments with an expected count below E are passages.  A
logistic link on the best segment's evidence, the passages' number and joint evidence gives the score.

The model is fitted on a bounded sample of labelled rows (at most about `sample_docs`, by a hash of doc_id; a part trains the
weights, the rest calibrates), so its tables and what the driver sees are bounded; every text is scored whole.

Edge cases: null or empty text scores as a text without passages; a null doc_id is scored, never trained on and not
held out; with no usable labels of both classes every weight is zero and all texts score alike (below one half);
repeated rows score alike; extra columns are ignored (pipeline: kept); an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netfacility.llm.common import id_column, ids_of

TOKEN = re.compile(r"\w+")
STEM = 4  # letters of a token that it falls back on
DRIFT = -0.25  # cost of a token without evidence
OUT_DDL = "doc_id long, held_out boolean, score double, predicted int, n_passages long, passages string"


class ToxicModel:
    """Token weights, extreme-value parameters and link, with the scan that uses them."""

    def __init__(self, weights: dict[str, float], stems: dict[str, float]):
        self.weights, self.stems = weights, stems
        self.rate, self.k, self.most = 1.0, 1.0, 0.05
        self.link = np.array([-3.0, 0.0, 0.0, 0.0])

    def values(self, tokens: list[str]) -> np.ndarray:
        memo = self.__dict__.setdefault("memo", {})
        if len(memo) > 400_000:
            memo.clear()
        new = set(tokens).difference(memo)
        for t in new:
            w = self.weights.get(t)
            memo[t] = w if w is not None else self.stems.get(t[:STEM], DRIFT) if len(t) > STEM else DRIFT
        return np.fromiter(map(memo.__getitem__, tokens), np.float64, len(tokens))

    @staticmethod
    def segments(values: np.ndarray) -> list[tuple[int, int, float]]:
        """All maximal-scoring segments (start, end, score), in one pass over the positive tokens.

        Every run keeps the place of the nearest earlier run that begins lower, so a search follows links and never
        steps over the runs between them.
        """
        total = [0.0, *np.cumsum(values).tolist()]
        runs: list[tuple[int, int, float, float, int]] = []  # start, end, cumulative score before and after, link
        for i in np.flatnonzero(values > 0).tolist():
            start, low, high = i, total[i], total[i + 1]
            j = len(runs) - 1
            while j >= 0 and runs[j][2] >= low:
                j = runs[j][4]
            while j >= 0 and runs[j][3] < high:  # joined with that run, whose own link is the next to ask
                start, low, link = runs[j][0], runs[j][2], runs[j][4]
                del runs[j:]
                j = link
            runs.append((start, i + 1, low, high, j))
        return [(a, b, r - s) for a, b, s, r, _ in runs]

    def evidence(self, segments: list, n: int) -> tuple[list[float], list]:
        """(best, passages, joint) evidence in nats, and the passages."""
        base = math.log(self.k * max(n, 1))
        strong = [(a, b, s) for a, b, s in segments if self.rate * s - base > -math.log(self.most)]
        best = max((self.rate * s - base for _, _, s in segments), default=-base)
        joint = sum(self.rate * s - base for _, _, s in strong)
        return [max(min(best, 60.0), -20.0) / 10, math.log1p(len(strong)), math.log1p(joint)], strong

    def score(self, features: list[float]) -> float:
        z = float(self.link[0] + np.dot(self.link[1:], features))
        return 1 / (1 + math.exp(-max(min(z, 500.0), -500.0)))


def _log_odds(n1: float, n0: float, prior_share: float) -> list:
    """Columns delta and z of tokens (toxic, clean): log-odds with an informative Dirichlet prior, among n1 toxic and n0 clean counts."""
    size = max(prior_share * (n1 + n0), prior_share)
    prior = size * (F.col("toxic") + F.col("clean")) / (n1 + n0)
    one, two = F.col("toxic") + prior, F.col("clean") + prior
    delta = F.log(one / (n1 + size - one)) - F.log(two / (n0 + size - two))
    return [delta.alias("delta"), (delta / F.sqrt(1 / one + 1 / two)).alias("z")]


def _count(batches):
    """Texts that hold a token (or a stem, marked by a leading space), by class."""
    counts: dict[str, list[int]] = {}
    for batch in batches:
        for text, toxic in zip(batch.column("text").to_pylist(), batch.column("toxic").to_pylist(), strict=True):
            words = set(TOKEN.findall((text or "").lower()))
            for w in words | {" " + w[:STEM] for w in words if len(w) > STEM}:
                counts.setdefault(w, [0, 0])[1 - toxic] += 1
        if len(counts) > 500_000:
            yield _counted(counts)
            counts = {}
    yield _counted(counts)


def _counted(counts: dict) -> pa.RecordBatch:
    return pa.record_batch([pa.array(list(counts), pa.string()), pa.array([c[0] for c in counts.values()], pa.int64()), pa.array([c[1] for c in counts.values()], pa.int64())], names=["token", "toxic", "clean"])


def held_out(doc_id):
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5)) == 0


def fit(docs: DataFrame, labels: DataFrame, sample_docs: int = 20_000, prior_share: float = 0.1, z_least: float = 3.0, least_texts: int = 4) -> ToxicModel:
    """Fit on labelled rows that aren't held out.  Bound: sample_docs rows of labels, and with them their tokens' weights."""
    usable = labels.select(F.col("doc_id").cast("long").alias("label_id"), F.col("toxic").cast("int").alias("toxic")).where("label_id is not null and toxic in (0, 1)")
    usable = usable.where(~held_out(F.col("label_id")))
    share = min(1.0, sample_docs / max(usable.count(), 1))
    hashed = F.pmod(F.xxhash64("label_id", F.lit(11)), F.lit(1_000_000))
    usable = usable.where(hashed < int(share * 1_000_000)).groupBy("label_id").agg(F.max("toxic").alias("toxic"), F.max(F.pmod(F.xxhash64("label_id", F.lit(12)), F.lit(5))).alias("part"))
    texts = docs.select(F.col("doc_id").cast("long").alias("label_id"), F.col("text").cast("string").alias("text"))
    sample = texts.join(F.broadcast(usable), "label_id")  # at most about sample_docs ids
    counted = sample.where("part < 4").select("text", "toxic").mapInArrow(_count, "token string, toxic long, clean long")
    counted = counted.groupBy("token").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    total = counted.groupBy(F.col("token").startswith(" ").alias("stem")).agg(F.sum("toxic").alias("t"), F.sum("clean").alias("c")).collect()
    tables: list[dict[str, float]] = [{}, {}]
    for r in total:  # one row for tokens, one for stems
        stem, t, c = r["stem"], r["t"], r["c"]
        if t and c:
            own = counted.where((F.col("token").startswith(" ") == stem) & (F.col("toxic") + F.col("clean") >= least_texts))
            rows = own.select(F.ltrim("token").alias("token"), *_log_odds(float(t), float(c), prior_share)).where(F.abs("z") >= z_least).collect()
            tables[stem] = {r["token"]: r["delta"] for r in rows}
    model = ToxicModel({w: v + DRIFT for w, v in tables[0].items()}, {w: v + DRIFT for w, v in tables[1].items()})
    _calibrate(model, sample.where("part >= 4").select("text", "toxic"))
    return model


def _calibrate(model: ToxicModel, sample: DataFrame) -> None:
    """Extreme-value parameters from clean texts, and the logistic link."""

    def run(batches):
        for batch in batches:
            best, tokens, hist, scores = [], [], [], []
            for text in batch.column("text").to_pylist():
                v = model.values(TOKEN.findall((text or "").lower()))
                seg = np.array([s for _, _, s in model.segments(v)])
                tokens.append(len(v))
                best.append(float(seg.max()) if len(seg) else 0.0)
                # tallies of values and scores in tenths (scores up to 1,000), so a row doesn't grow with its text
                scores.append(np.unique(np.round(np.minimum(seg, 1000.0), 1), return_counts=True))
                hist.append(np.unique(np.round(v, 1), return_counts=True))
            kind = pa.list_(pa.float64())
            lists = [pa.array([x[k].astype(np.float64) for x in pairs], kind) for pairs in (scores, hist) for k in (0, 1)]
            yield pa.record_batch([batch.column("toxic"), pa.array(tokens, pa.int64()), pa.array(best, pa.float64()), *lists], names=["toxic", "n", "best", "scores", "often", "value", "times"])

    rows = sample.mapInArrow(run, "toxic int, n long, best double, scores array<double>, often array<double>, value array<double>, times array<double>").collect()
    clean = [r for r in rows if r["toxic"] == 0]
    if len(clean) in (0, len(rows)):
        return
    tally: dict[float, float] = {}
    for r in clean:
        for v, n in zip(r["value"], r["times"], strict=True):
            tally[v] = tally.get(v, 0.0) + n
    v, p = np.array(list(tally)), np.array(list(tally.values()))
    p = p / max(p.sum(), 1)
    if (v > 0).any() and (v * p).sum() < 0:
        lo, hi = 0.0, 20.0
        for _ in range(80):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if (p * np.exp(np.minimum(mid * v, 600))).sum() < 1 else (lo, mid)
        model.rate = max(min(hi, 5.0), 0.05)
    n, s = np.array([r["n"] for r in clean], np.float64), np.array([r["best"] for r in clean])
    model.k = float(len(clean) / max((n * np.exp(-model.rate * s)).sum(), 1e-9))
    model.k = min(max(model.k, 1e-4), 1.0)
    x = np.array([[1.0, *model.evidence([(0, 0, t) for t, k in zip(r["scores"], r["often"], strict=True) for _ in range(int(k))], r["n"])[0]] for r in rows])
    y = np.array([r["toxic"] for r in rows], np.float64)
    w, ridge = np.zeros(4), np.diag([1e-3, 0.05, 0.05, 0.05])
    for _ in range(50):  # Newton steps of the ridge-penalised likelihood
        q = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (q * (1 - q))[:, None]) + ridge, x.T @ (y - q) - ridge @ w)
        w = w + step
        if np.abs(step).max() < 1e-9:
            break
    model.link = w


def _score(model: ToxicModel, keep: bool):
    def run(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                piece = batch.slice(lo, 256)
                texts = [t or "" for t in piece.column("text").to_pylist()]
                tokens = [TOKEN.findall(t.lower()) for t in texts]
                values = model.values([w for ws in tokens for w in ws])
                ends = np.cumsum([len(ws) for ws in tokens])
                score, count, where = [], [], []
                for text, ws, end in zip(texts, tokens, ends.tolist(), strict=True):
                    v = values[end - len(ws) : end]
                    features, strong = model.evidence(model.segments(v) if (v > 0).any() else [], len(ws))
                    score.append(model.score(features))
                    count.append(len(strong))
                    spans = ""
                    if strong:
                        low = text.lower()
                        at = [m.span() for m in TOKEN.finditer(low)]
                        spans = ",".join(f"{at[a][0]}:{at[b - 1][1]}" for a, b, _ in strong)
                    where.append(spans)
                flag = np.array(score) >= 0.5
                if keep:
                    yield piece.filter(pa.array(~flag))
                    continue
                ids, null = ids_of(piece.column("doc_id"))
                yield pa.record_batch([id_column(ids, null), piece.column("held"), pa.array(score), pa.array(flag.astype(np.int32)), pa.array(count, pa.int64()), pa.array(where, pa.string())], names=["doc_id", "held_out", "score", "predicted", "n_passages", "passages"])

    return run


def score_toxicity(docs: DataFrame, model: ToxicModel) -> DataFrame:
    """doc_id, held_out, score, predicted, n_passages, passages (start:end in code points of the lower-cased text)."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(_score(model, False), OUT_DDL)


def reject_toxic(docs: DataFrame, model: ToxicModel) -> DataFrame:
    """The rows of `docs` that the model doesn't call toxic; columns as they came."""
    return docs.mapInArrow(_score(model, True), docs.schema)


def op1_toxic_segments(spark, sf_dir: str) -> DataFrame:
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    return score_toxicity(docs, fit(docs, labels))
