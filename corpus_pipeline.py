"""From raw documents to token ids: each stage's result is written as Parquet and read again as the next one's input.

Toxic documents go; of each group of near-duplicates one document stays; documents that hold benchmark items go;
live-looking credentials are cut out of the texts; what is left is encoded, and decoded again from its ids. All but the last stage return the
columns of ``documents``. Every stage bounds the rows that a Python worker gets at once. Null or empty texts are clean, unlinked and encode to nothing; an empty table passes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from actlift.llm import bpe, decontaminate, neardup, secrets, toxicity
from actlift.llm.shared import bounded_batches, materialise, release


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    bounded_batches(spark)
    return toxicity.reject_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    bounded_batches(spark)
    return neardup.keep_one(docs)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    bounded_batches(spark)
    return decontaminate.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def cut_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    bounded_batches(spark)
    return secrets.redact_live(docs)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    bounded_batches(spark)
    return bpe.digest(docs, keep=("doc_id", "lang", "source"), with_ids=True)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_copies),
    ("decontamination", drop_benchmark),
    ("secrets", cut_secrets),
    ("bpe", encode_tokens),
]

#: Two stages rest on fitted weights and on token ids that SQL cannot express; tests/llm compares them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        before, docs = docs, materialise(stage(spark, docs, sf_dir), f"stage-{name}")
        release(before)
    return docs
