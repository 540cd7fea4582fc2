"""The pipeline against its stages' rules, by brute force on what each kept."""

import hashlib

import corpus_pipeline
from netfacility import _tokenizer_assets
import sentencepiece

from netfacility.llm.op1_toxic_segments import fit, score_toxicity
from netfacility.llm.op6_spaced_seeds import find_leaks

SF = "/root/testdata/sf0.001"


def shingles(text, size=5):
    w = (text or "").lower().encode().split()
    return {tuple(w[i : i + size]) for i in range(len(w) - size + 1)} if len(w) >= size else {tuple(w)} if w else set()


def test_stages_take_effect(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    labels, benchmark = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("labels", "benchmark"))
    columns, kept = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF).cache()
        assert docs.columns == columns, name
        kept[name] = {r["doc_id"]: r["text"] for r in docs.collect()}
    every = spark.read.parquet(f"{SF}/documents.parquet")
    toxic = {r["doc_id"] for r in score_toxicity(every, fit(every, labels)).where("predicted = 1").collect()}
    assert set(kept["toxicity"]) == {r["doc_id"] for r in every.collect()} - toxic
    sets = {i: shingles(t) for i, t in kept["toxicity"].items()}
    ids = sorted(sets)
    least = {i: i for i in ids}
    links = [(a, b) for x, a in enumerate(ids) for b in ids[x + 1 :] if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
    for _ in ids:
        for a, b in links:
            least[a] = least[b] = min(least[a], least[b])
    assert set(kept["near_duplicates"]) == {i for i in ids if least[i] == i}
    leaked = {r["doc_id"] for r in find_leaks(every, benchmark).collect()}
    assert set(kept["decontamination"]) == set(kept["near_duplicates"]) - leaked
    assert set(kept["secrets"]) == set(kept["decontamination"])
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    final = {r["doc_id"]: r for r in corpus_pipeline.run(spark, SF).collect()}
    assert set(final) == set(kept["secrets"])
    for i, r in final.items():
        assert r["text"] == kept["secrets"][i]
        assert r["ids_sha256"] == hashlib.sha256(",".join(map(str, sp.encode(r["text"]))).encode()).hexdigest()
