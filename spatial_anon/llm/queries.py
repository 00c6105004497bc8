"""Queries of the training-data operators: each applies its operator to the whole of its table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat_collapse, decontaminate, disclosure, html_content, language_id, license_scan, line_templates, ngram_join, packing, winnowing
from .common import table
from .oracles import ORACLES


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from spatial_anon import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan_licenses(table(spark, sf_dir, "documents"))


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(table(spark, sf_dir, "documents"))


def op3_chat_collapse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_collapse.render_conversations(table(spark, sf_dir, "conversations"))


def op4_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return winnowing.compare_with_next(table(spark, sf_dir, "documents"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), tokenizer_path())


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return disclosure.report(table(spark, sf_dir, "documents"))


def op8_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_content.extract(table(spark, sf_dir, "pages"))


def op9_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.jaccard_components(table(spark, sf_dir, "documents"))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document with what line deduplication left of its text."""
    out = line_templates.drop_recurring_lines(table(spark, sf_dir, "documents"), with_counts=True)
    return out.select("doc_id", "text", F.col("n_lines"), F.col("n_dropped"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_license_scan, op2_language_id, op3_chat_collapse, op4_decontaminate, op5_fingerprint, op6_packing, op7_pii, op8_html_text, op9_ngram_join, op10_line_dedup)
}
SQL = ORACLES
