"""The corpus pipeline: quality rules, line dedup, near-dedup, decontamination, packing.

Every stage takes an empty table, null ids, null, empty and very long texts, repeated
rows and extra columns of any name; all but the last return the columns they got.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearpattern.llm import decontam, linededup, neardup, packing, quality
from nearpattern.llm.common import read_table, stage


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail no rule. Null and empty texts have too few words and go; repeated rows are judged alike."""
    return quality.keep_good(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated chunks go from the texts; the documents and their other columns stay."""
    clean = linededup.dedup_lines(docs)
    return clean.withColumn("n_chars", F.length("text").cast("bigint")) if "n_chars" in docs.columns else clean


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of similarity 0.8 or more, also of repeated rows. Rows without words or id stay."""
    return neardup.keep_one(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which less than a twentieth of the words stand in the benchmark. Null and empty texts are clean and stay."""
    return decontam.drop_contaminated(docs, read_table(spark, sf_dir, "benchmark"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the documents that are left, with their places in sequences."""
    return packing.pack(docs)


STAGES = [("quality rules", quality_rules), ("line dedup", line_dedup), ("near-dedup", near_dedup), ("decontamination", decontaminate), ("packing", pack)]

#: Near-dedup, suffix arrays and packing can't be expressed in SQL; tests compare them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage_function in STAGES:
        docs = stage(stage_function(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
