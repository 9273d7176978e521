"""The corpus pipeline: each stage's result is written as Parquet and read back as the next one's input."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketgrove.llm import decontaminate, near_dedup, packing, quality_knn, suffix_dedup, toxicity
from basketgrove.llm.shared import discard, materialise

#: A text scored at or above this goes.
TOXIC = 0.5
#: A column of this name alone is no part of the documents; one named score is the user's.
SCORE = "basketgrove_toxicity"
#: Texts linked by this share of common word shingles or more are near copies.
NEAR = (80, 100)


def clean_of_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    scored = quality_knn.score(docs, toxicity.learn(docs, labels), out=SCORE)
    return scored.filter(F.col(SCORE) < TOXIC).select(*docs.columns)


def one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dedup.keep_one(docs, NEAR)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return suffix_dedup.cut(docs)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    benchmark = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    return decontaminate.scan(docs, benchmark, mode="documents")


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, packing.public_vocabulary())


STAGES = [
    ("toxicity", clean_of_toxic),
    ("near_dedup", one_of_near_copies),
    ("suffix_dedup", without_repeats),
    ("decontaminate", without_benchmark),
    ("packing", packed),
]

#: SQL can't score with the network, so the pipeline is tested stage by stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pieces of the packed corpus. Extra columns of the documents pass through all stages but the last."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        before, docs = docs, materialise(stage(spark, docs, sf_dir))
        discard(before)  # no later stage reads it
    return docs
