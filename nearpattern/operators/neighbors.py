"""Neighbour relations in long and packed form, forward and reverse."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def forward_lists(knn: DataFrame) -> DataFrame:
    """u and nbrs, its neighbours in order of rank; a prefix is ``slice(nbrs, 1, k)``."""
    packed = F.array_sort(F.collect_list(F.struct("rank", "v")))
    return knn.groupBy("u").agg(F.transform(packed, lambda e: e["v"]).alias("nbrs"))


def reverse_lists(knn: DataFrame, k: int) -> DataFrame:
    """v, srcs (who lists v, by rank then id) and cum, where cum[r-1] counts those with rank up to r."""
    packed = F.array_sort(F.collect_list(F.struct("rank", "u")))
    grouped = knn.where(F.col("rank") <= k).groupBy("v").agg(packed.alias("own"))
    cum = F.transform(F.sequence(F.lit(1), F.lit(k)), lambda r: F.size(F.filter("own", lambda e: e["rank"] <= r)))
    return grouped.select("v", F.transform("own", lambda e: e["u"]).alias("srcs"), cum.alias("cum"))


def clause_counts(knn: DataFrame, k: int) -> tuple[DataFrame, DataFrame]:
    """Candidates of a clause with one end bound: (u, n) forward and (v, n) in reverse."""
    prefix = knn.where(F.col("rank") <= k)
    return prefix.groupBy("u").agg(F.count("*").alias("n")), prefix.groupBy("v").agg(F.count("*").alias("n"))


def mutual_pairs(knn: DataFrame) -> DataFrame:
    """u, v, rank: the least k at which each is among the other's k nearest, one join for all k."""
    back = knn.select(F.col("v").alias("u"), F.col("u").alias("v"), F.col("rank").alias("back"))
    return knn.join(back, ["u", "v"]).select("u", "v", F.greatest("rank", "back").alias("rank"))


def write_neighbors(knn: DataFrame, path: str, parts: int = 32) -> None:
    """Long form in folders by rank band (1, 2, 3-4, 5-8, ...), so that a small k skips files."""
    band = F.ceil(F.log2("rank")).cast("int")
    knn.withColumn("band", band).repartition("band", F.pmod(F.xxhash64("u"), F.lit(parts))).sortWithinPartitions("u", "rank").write.mode("overwrite").partitionBy("band").parquet(path)


def read_prefix(spark, path: str, k: int) -> DataFrame:
    """The first k ranks; bands beyond are not opened."""
    top = max(0, (k - 1).bit_length())
    return spark.read.parquet(path).where((F.col("band") <= top) & (F.col("rank") <= k)).drop("band")


def within_prefix(lists: DataFrame, d: float) -> DataFrame:
    """The part of distance lists (u, v, dist) up to d."""
    return lists.where(F.col("dist") <= d)


def packed_distances(lists: DataFrame) -> DataFrame:
    """u and its (dist, v) entries in ascending order."""
    return lists.groupBy("u").agg(F.array_sort(F.collect_list(F.struct("dist", "v"))).alias("entries"))
