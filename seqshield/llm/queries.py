"""Queries and SQL of the training-data operators, each over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from seqshield.llm import bpe, exact_dedup, html_extract, license_scan, pii, quality_model, quality_rules, simhash, source_mix, token_count
from seqshield.llm.common import table

Query = Callable[[SparkSession, str], DataFrame]


def queries() -> dict[str, Query]:
    docs = lambda spark, d: table(spark, d, "documents")
    return {
        "op1_exact_dedup": lambda s, d: exact_dedup.annotate(docs(s, d)),
        "op2_html_extraction": lambda s, d: html_extract.extract(table(s, d, "pages")),
        "op3_pii": lambda s, d: pii.spans(docs(s, d)),
        "op4_quality_rules": lambda s, d: quality_rules.assess(docs(s, d)),
        "op5_token_counts": lambda s, d: token_count.recount(docs(s, d)),
        "op6_simhash": lambda s, d: simhash.assign(docs(s, d)),
        "op7_quality_classifier": lambda s, d: quality_model.resample(docs(s, d), table(s, d, "labels")),
        "op8_license_scan": lambda s, d: license_scan.scan(docs(s, d)),
        "op9_source_mix": lambda s, d: source_mix.mix(docs(s, d)),
        "op10_bpe": lambda s, d: bpe.digests(docs(s, d)),
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_exact_dedup": exact_dedup.ORACLE, "op4_quality_rules": quality_rules.ORACLE, "op9_source_mix": source_mix.ORACLE}
