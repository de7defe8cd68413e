"""The registered queries: each operator, with production parameters, over its whole tables."""

from __future__ import annotations

from collections.abc import Callable

from tessella import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import bpe, fingerprints, license_scan, line_dedup, packing, quality_rules, secret_scan, simhash, substring_dedup, weak_labels
from .common import table

WORD_VOCABULARY = _tokenizer_assets.path("word_bpe_49k.json")
BYTE_VOCABULARY = _tokenizer_assets.path("byte_bpe_50k.json")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    docs = lambda s, d: table(s, d, "documents")
    labels = lambda s, d: table(s, d, "labels")
    return {
        "op1_line_dedup": lambda s, d: line_dedup.line_report(docs(s, d), line_dedup.WIDE_EDITS),
        "op2_license_scan": lambda s, d: license_scan.license_matches(docs(s, d)),
        "op3_best_fit_packing": lambda s, d: packing.pack(docs(s, d), WORD_VOCABULARY),
        "op4_quality_classifier": lambda s, d: weak_labels.classify(docs(s, d)),
        "op5_quality_rules": lambda s, d: quality_rules.quality_rules(docs(s, d), labels(s, d)),
        "op6_bpe_codec": lambda s, d: bpe.encode_digests(docs(s, d), BYTE_VOCABULARY),
        "op7_secret_scan": lambda s, d: secret_scan.scan(docs(s, d), labels(s, d)),
        "op8_fingerprints": lambda s, d: fingerprints.fingerprint_pairs(docs(s, d)),
        "op9_substring_dedup": lambda s, d: substring_dedup.repeat_report(docs(s, d)),
        "op10_simhash_dedup": lambda s, d: simhash.fingerprint_rows(docs(s, d)),
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_license_scan": license_scan.oracle()}
