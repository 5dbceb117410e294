"""The corpus pipeline: stages over documents, each written as Parquet and reread by the next.

Toxic documents go; of each class of near copies (five words, similarity 0.8) the smallest doc_id
stays; documents that hold a benchmark item go; personal data in the texts is replaced by its kind;
the rest is encoded. Every stage keeps the columns of documents but the last, which returns a row per
document left: doc_id, its token ids as packed little-endian 32-bit integers, and digests of the ids
and of the text decoded from them. Nulls, empty and repeated rows, empty tables and extra columns are
treated as the operators' docstrings say.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tierfold.llm import bpe, common, decontam, ngram_join, pii, toxicity

VOCABULARY = "byte_bpe_50k.json"


def clean_of_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.keep_clean(docs, common.table(spark, sf_dir, "labels", "doc_id", "quality", "toxic"))


def one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.keep_one(docs, 5, 80)


def clean_of_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.drop_contaminated(docs, common.table(spark, sf_dir, "benchmark", "item_id", "text"))


def without_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = pii.learn(docs)
    return pii.redact(docs, model[1] if model else None)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe.digests(bpe.encode_documents(docs, VOCABULARY), "ids_packed")


STAGES = [
    ("toxicity", clean_of_toxic),
    ("near_copies", one_of_near_copies),
    ("decontamination", clean_of_benchmark),
    ("personal_data", without_personal_data),
    ("bpe", encoded),
]

#: SQL cannot express the trained models of the stages; tests use brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        before = docs
        with common.scratch(spark, lambda: docs):  # noqa: B023  what a stage wrote on its way goes with its input
            docs = common.written(stage(spark, before, sf_dir), name)
        common.discard(before)
    return STAGES[-1][1](spark, docs, sf_dir)
