"""The corpus pipeline: quality rules, line dedup, near-dedup, secret redaction, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept; run()
writes each stage as Parquet in the shared folder and reads it again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tessella.llm import line_dedup, packing, quality_rules, secret_scan, simhash
from tessella.llm.common import materialise, table
from tessella.llm.queries import WORD_VOCABULARY


def pass_quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.keep_good(docs, table(spark, sf_dir, "labels"))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup.dedup_lines(docs, line_dedup.WIDE_EDITS)


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_dissimilar(docs)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secret_scan.redact(docs, table(spark, sf_dir, "labels"))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, WORD_VOCABULARY)


STAGES = [
    ("quality rules", pass_quality_rules),
    ("line dedup", drop_repeated_lines),
    ("near dedup", keep_one_of_each_group),
    ("secret scans", redact_secrets),
    ("packing", pack_sequences),
]

#: Tokens, automata and random splits can't be said in SQL; tests hold the operators behind the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir))
    return docs
