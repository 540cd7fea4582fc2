"""Operators with a trained model or a tolerance: held-out accuracy and planted cases."""

import random
import zlib

import numpy as np
import pytest

from netfacility.llm.op1_toxic_segments import ToxicModel, fit, reject_toxic, score_toxicity
from netfacility.llm.op6_spaced_seeds import MASKS, drop_leaks, find_leaks

SF = "/root/testdata/sf0.1"


def brute_segments(v):
    """All maximal segments: the best one, then both sides again."""
    best = (0.0, 0, 0)
    for a in range(len(v)):
        s = 0.0
        for b in range(a, len(v)):
            s += v[b]
            if s > best[0] + 1e-12:
                best = (s, a, b + 1)
    if best[0] <= 0:
        return []
    s, a, b = best
    return brute_segments(v[:a]) + [(a, b, s)] + [(x + b, y + b, t) for x, y, t in brute_segments(v[b:])]


def test_segments_equal_brute_force():
    rng = random.Random(2)
    for _ in range(300):
        v = np.array([rng.choice([-3, -1, -0.5, 2, 4.25, 7]) + rng.random() for _ in range(rng.randint(0, 14))])
        got, want = ToxicModel.segments(v), brute_segments(v)
        assert [x[:2] for x in got] == [x[:2] for x in want]
        assert np.allclose([x[2] for x in got], [x[2] for x in want])


def test_toxicity_on_held_out_labels(spark):
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    model = fit(docs, labels)
    truth = {r["doc_id"]: r["toxic"] for r in labels.collect()}
    rows = score_toxicity(docs, model).collect()
    assert len(rows) == docs.count()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5) for r in rows)
    held = [(truth[r["doc_id"]], r["predicted"]) for r in rows if r["held_out"] and r["doc_id"] in truth]
    caught = sum(p for t, p in held if t) / max(1, sum(t for t, _ in held))
    wrong = sum(p for t, p in held if not t) / max(1, sum(1 - t for t, _ in held))
    assert caught > 0.9 and wrong < 0.02
    kept = reject_toxic(docs, model)
    assert kept.columns == docs.columns and kept.count() == sum(1 - r["predicted"] for r in rows)


def test_toxicity_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (4, 0), (8, 0)], "doc_id long, toxic int")
    for lab in (labels, labels.where("false")):
        model = fit(odd, lab)
        assert score_toxicity(odd, model).count() == 12
        assert reject_toxic(odd, model).columns == odd.columns
        assert score_toxicity(none, model).count() == 0
    assert all(r["predicted"] == 0 for r in score_toxicity(odd, fit(odd, labels.where("false"))).collect())


def words(rng, n):
    return [rng.choice("the of and to in that is was for it with as on be at by this had not are but from or have an they which one you were".split()) + rng.choice(["", "", "x", "y", "z"]) for _ in range(n)]


@pytest.mark.parametrize("every", [0, 5, 6, 7, 9, 12])
def test_leaks_with_substitutions(spark, every):
    rng = random.Random(every)
    items = [(i, " ".join(words(rng, 40))) for i in range(30)]
    docs, want = [], set()
    for d in range(60):
        own = words(rng, 150)
        if d % 3 == 0:
            piece = items[d % 30][1].split()
            for j in range(every and 2, len(piece), every or 99):
                piece[j] = "changed"
            own[50:50] = piece
            want.add((d, d % 30))
        docs.append((d, " ".join(own).upper() if d % 2 else ", ".join(own)))
    got = find_leaks(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert {(r["doc_id"], r["item_id"]) for r in got.collect()} == want


def test_leaks_only_verified(spark):
    got = leak_counts(spark, ["a b c d e f g h i j k l m n o p q r s t"], ["a b c d e f g h x x x x x x x", "A, B; c d e f g h i j k l m n o p q r s t"])
    assert got == {(1, 0): (20, 20)}
    assert all(m[0] == m[-1] == "1" for m in MASKS)


def leak_counts(spark, items, texts):
    """{(text, item): (words, matches)} that find_leaks reports."""
    docs, bench = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    return {(r["doc_id"], r["item_id"]): (r["n_words"], r["n_match"]) for r in find_leaks(docs, bench).collect()}


def test_leaks_across_segments_and_copies(spark):
    """Items longer than a segment, one of them twice, in repeated texts of several segments, with every ninth word changed."""
    rng = random.Random(11)
    items = [[f"w{k}x{j}" for j in range(n)] for k, n in enumerate((20, 700, 1500))]
    items.append(items[1])
    texts = []
    for k, at in ((0, 505), (1, 0), (1, 400), (2, 1023), (2, 1024)):
        copy = ["changed" if j % 9 == 4 else w for j, w in enumerate(items[k])]
        texts += [[f"f{rng.random()}" for _ in range(at)] + copy + ["end"] * rng.randint(0, 600)] * 2
    got = leak_counts(spark, [" ".join(i) for i in items], [" ".join(t) for t in texts])
    want = [(t, i) for t in range(10) for i in ((0,), (1, 3), (1, 3), (2,), (2,))[t // 2]]
    assert set(got) == set(want)
    for (t, i), (size, match) in got.items():
        changed = sum(j % 9 == 4 for j in range(len(items[i])))
        assert match == len(items[i]) - changed and match <= size <= len(items[i])


def test_leaks_best_run_equals_brute_force():
    from netfacility.llm.op6_spaced_seeds import best_run

    rng = random.Random(5)
    for _ in range(400):
        same = np.array([rng.random() < rng.choice([0.5, 0.8, 0.95]) for _ in range(rng.randint(1, 40))])
        runs = [(int(same[a:b].sum()), a - b, -a) for a in range(len(same)) for b in range(a + 1, len(same) + 1) if same[a:b].any() and 5 * same[a:b].sum() >= 4 * (b - a)]
        most, length, a = max(runs, default=(0, 0, 0))
        assert best_run(same) == (-a, -a - length, most)


@pytest.mark.parametrize("n", range(8, 21))
def test_leaks_of_short_items_with_changes(spark, n):
    """One change anywhere, or two near both ends, of which at least 0.8 of the item is left."""
    changes = [(p,) for p in range(n)] + [(p, n - 1 - q) for p in range(4) for q in range(4) if n >= 15]
    pairs = []
    for k, where in enumerate(changes):
        item = [f"w{k}x{j}" for j in range(n)]
        copy = ["changed" if j in where else w for j, w in enumerate(item)]
        pairs.append((item, [f"before{k}x{j}" for j in range(9)] + copy + [f"after{k}x{j}" for j in range(9)]))
    got = {at: match for at, (_, match) in leak_counts(spark, [" ".join(i) for i, _ in pairs], [" ".join(t) for _, t in pairs]).items()}
    assert set(got) == {(k, k) for k in range(len(pairs))}
    assert all(min(16, -(-4 * n // 5)) <= got[k, k] <= n - len(w) for k, w in enumerate(changes))


def test_leaks_odd_rows(spark, odd, none):
    items = spark.createDataFrame([(1, "the same words are here and the same words are there for all of us to see today"), (2, None), (3, ""), (None, "word " * 20), (5, "one two")], "item_id long, text string")
    got = sorted((r["doc_id"], r["item_id"]) for r in find_leaks(odd, items).collect())
    assert got == [(6, 1), (6, 1), (7, 1), (8, -1)]
    assert drop_leaks(odd, items).count() == 8 and drop_leaks(odd, items).columns == odd.columns
    assert find_leaks(none, items).count() == 0 and find_leaks(odd, items.where("false")).count() == 0


def test_segments_are_found_in_linear_time():
    import time

    from netfacility.llm.op1_toxic_segments import ToxicModel

    values = np.tile([1.0, -1.5], 100_000)  # falling sums: every run begins lower than all before it
    began = time.process_time()
    assert len(ToxicModel.segments(values)) == 100_000
    assert time.process_time() - began < 5
