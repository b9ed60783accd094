"""Edge lists and rankings from and to files of other formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "s bigint, p bigint, o bigint"
RANKING_SCHEMA = "u bigint, rank int, v bigint"
FORMATS = ("parquet", "csv", "json", "orc")


def read_edges(spark: SparkSession, path: str, format: str = "parquet", schema: str = EDGE_SCHEMA) -> DataFrame:
    """Distinct edges s, p, o (or a ranking, with its schema) from parquet, csv, json or orc."""
    reader = spark.read.schema(schema)
    if format == "csv":
        reader = reader.option("header", True)
    return reader.format(format).load(path).distinct()


def write_edges(edges: DataFrame, path: str, format: str = "parquet") -> None:
    writer = edges.write.mode("overwrite")
    if format == "csv":
        writer = writer.option("header", True)
    writer.format(format).save(path)


def read_triples_text(spark: SparkSession, path: str) -> DataFrame:
    """Lines of ``<subject> <predicate> <object> .`` as strings s, p, o; other lines are left out."""
    term = r"(<[^>]*>|_:\S+|\"(?:[^\"\\]|\\.)*\"\S*)"
    line = rf"^\s*{term}\s+{term}\s+{term}\s*\.\s*$"
    lines = spark.read.text(path).where(F.col("value").rlike(line))
    return lines.select(*(F.regexp_extract("value", line, i).alias(c) for i, c in enumerate("spo", 1))).distinct()


def read_edge_lines(spark: SparkSession, path: str) -> DataFrame:
    """Text lines of three whole numbers as edges; other lines are left out."""
    line = r"^\s*(\d+)\s+(\d+)\s+(\d+)\s*$"
    lines = spark.read.text(path).where(F.col("value").rlike(line))
    return lines.select(*(F.regexp_extract("value", line, i).cast("bigint").alias(c) for i, c in enumerate("spo", 1))).distinct()


def access_path(constants: str) -> str:
    """The copy of the edges that serves constants at these positions (a string over s, p, o).

    ``p_o``: by predicate, sorted by object; ``s``: sorted by subject; ``p_s``: by predicate, sorted by subject.
    """
    if "o" in constants and "s" not in constants:
        return "p_o"
    return "p_s" if "p" in constants or not constants else "s"


def write_result(df: DataFrame, path: str) -> None:
    """Overwrite a result; the same call twice leaves one result."""
    df.write.mode("overwrite").parquet(path)
