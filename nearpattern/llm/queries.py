"""The queries of the training-data operators: thin, whole tables, production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from nearpattern.llm import decontam, html, linededup, lm, neardup, packing, quality, secrets, sharding, sstable
from nearpattern.llm.common import read_table
from nearpattern.llm.oracles import ORACLES as ORACLES


def op1_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(read_table(spark, sf_dir, "documents"))


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign(read_table(spark, sf_dir, "documents"))


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(read_table(spark, sf_dir, "documents"))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    columns = ("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_lines", "mask")
    return quality.verdicts(read_table(spark, sf_dir, "documents")).select(*columns)


def quality_ablations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per rule of the policy: documents that fail it, and documents that only it rejects, from the ledger's masks."""
    return quality.ablations(quality.ledger(read_table(spark, sf_dir, "documents")))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contamination(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))


def op5_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.extract(read_table(spark, sf_dir, "pages"))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.dedup_lines(read_table(spark, sf_dir, "documents"), report=True)


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read_table(spark, sf_dir, "documents"))


def op9_token_tables(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sstable.round_trip(read_table(spark, sf_dir, "documents"))


def op10_lm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score(read_table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_near_duplicates, op2_sharding, op3_secret_scan, op4_quality_rules, op5_html_text, op6_line_dedup, op7_packing, op8_decontamination, op9_token_tables, op10_lm_scores, quality_ablations)
}
