"""The operators' queries, with production parameters over whole tables, and their SQL where SQL can express them."""

from __future__ import annotations

from shapeclean import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, language_id, line_dedup, packing, quality_classifier, quality_rules, sharding, simhash_golay, tool_calls, url_lists
from .common import table
from .oracles import ORACLES

N_SHARDS = 24


def op1_tool_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    calls, results = tool_calls.fixture(table(spark, sf_dir, "conversations"))
    return tool_calls.link(calls, results, tool_calls.SCHEMAS)


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(table(spark, sf_dir, "documents"), sharding.grid(N_SHARDS)).withColumn("law", F.lit("key"))


def op3_url_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    captures, entries = url_lists.fixture(table(spark, sf_dir, "pages"))
    return url_lists.judge(captures, entries)


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_rules(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_classifier.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_golay.near_duplicates(table(spark, sf_dir, "documents"))


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.digest(decontaminate.scan(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return line_dedup.remove_lines(docs, report=True, min_words=1)


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


QUERIES = {
    "op1_tool_calls": op1_tool_calls,
    "op2_sharding": op2_sharding,
    "op3_url_lists": op3_url_lists,
    "op4_quality_rules": op4_quality_rules,
    "op5_quality_classifier": op5_quality_classifier,
    "op6_simhash": op6_simhash,
    "op7_packing": op7_packing,
    "op8_decontamination": op8_decontamination,
    "op9_line_dedup": op9_line_dedup,
    "op10_language_id": op10_language_id,
}

__all__ = ["ORACLES", "QUERIES"]
