"""A training-data pipeline: five stages over ``documents``, each one operator on all that its predecessor kept.

toxicity rejects documents that score 0.7 or more; exact_dedup keeps one document of each group of equal texts, near_dedup one of each
group of texts whose five-word shingles are similar by 0.8 or more;
decontamination rejects documents that contain a benchmark item; bpe encodes what is left and decodes it again. All but the
last return the columns of their input. Each stage's result is a Parquet table that the next one reads.

Empty tables give empty results; nulls, repeated rows and extra columns are as each operator defines them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evq.llm import bpe_codec, decontamination, exact_dedup, simhash_dedup, toxicity
from evq.llm.contracts import table, vocabulary
from evq.llm.shared import fold, written


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.kept(docs, table(spark, sf_dir, "labels"), training=fold(F.col("doc_id"), 3) != 1)


def exact_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.keepers(docs)


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash_dedup.keepers(docs, similar=True)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontamination.clean(docs, table(spark, sf_dir, "benchmark"))


def bpe_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe_codec.round_trips(docs, vocabulary("byte_bpe_50k.json"))


STAGES = [
    ("toxicity", toxicity_stage),
    ("exact_dedup", exact_dedup_stage),
    ("near_dedup", near_dedup_stage),
    ("decontamination", decontamination_stage),
    ("bpe", bpe_stage),
]

#: A learned classifier and the tokenizer are out of SQL's reach; tests/llm compare the stages with brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
