"""Corpus pipeline: five stages over `documents`, each written as Parquet and read again as the next one's input.

1. toxicity: documents that the segment model rejects go;
2. near duplicates: n-gram Jaccard join (five words, 0.8), one document of each group stays;
3. decontamination: documents that hold a benchmark passage go;
4. secrets: every span found is replaced by a mark;
5. pieces: token counts and digests of encoding and decoding are added.
"""

from __future__ import annotations

from netfacility import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from netfacility.llm.common import materialize
from netfacility.llm.op1_toxic_segments import fit, reject_toxic
from netfacility.llm.op4_secret_markov import mask_secrets
from netfacility.llm.op6_spaced_seeds import drop_leaks
from netfacility.llm.op7_parity_join import keep_one_of_each
from netfacility.llm.op10_pieces import add_pieces


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return reject_toxic(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mask_secrets(docs)


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return add_pieces(docs, _tokenizer_assets.path("piece_bpe_32k.model"))


STAGES = [
    ("toxicity", toxicity),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("secrets", secrets),
    ("pieces", pieces),
]
ORACLE_SQL = None  # trained models and tokenizers: tested against brute force instead


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
