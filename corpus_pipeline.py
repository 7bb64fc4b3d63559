"""From documents to packed sequences: quality rules, line dedup, near-dedup, benchmark decontamination, packing."""

from __future__ import annotations

from shapeclean import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shapeclean.llm import decontaminate, line_dedup, packing, quality_rules, simhash_golay
from shapeclean.llm.common import discard, n_written, table, written


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.keep_good(docs, table(spark, sf_dir, "labels"))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    cleaned = line_dedup.remove_lines(docs, min_words=1)
    return cleaned.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else cleaned


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash_golay.keep_one(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("quality_rules", rules),
    ("line_dedup", lines),
    ("simhash_near_dedup", near_dedup),
    ("decontamination", decontamination),
    ("packing", pack),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows; what the others wrote on the way is deleted once a stage's result is stored."""
    docs = table(spark, sf_dir, "documents")
    first = n_written()
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir))
        discard(spark, first, keep=1)
    return STAGES[-1][1](spark, docs, sf_dir)
