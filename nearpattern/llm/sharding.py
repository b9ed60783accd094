"""Operator 2, sharding by jump consistent hashing.

A stable key and the number of shards alone decide the shard; no ring or table is
kept. When a shard is appended, a key stays or moves to the new shard.

Keys are BIGINT; a null key goes by key 0. Null texts are empty (size 8, crc32 0); long
texts are read whole, other columns are not read. Repeated rows share a shard and get
slots of their own. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from nearpattern.llm.common import narrow

#: Pieces into which each shard is dealt so that slots are numbered in parallel; bounds the broadcast offsets.
PIECES = 512

#: Fixed values of the jump hash: the multiplier of its linear congruential generator.
_MULTIPLIER = np.uint64(2862933555777941757)


def jump(keys: np.ndarray, shards: int) -> np.ndarray:
    """Shard of each 64-bit key; all keys jump together until none can jump again."""
    state = keys.astype(np.uint64)
    at = np.zeros(len(state), np.int64)
    live = np.arange(len(state))
    ahead = np.zeros(len(state), np.int64)
    while len(live):
        at[live] = ahead[live]
        state[live] = state[live] * _MULTIPLIER + np.uint64(1)
        draw = (state[live] >> np.uint64(33)).astype(np.float64) + 1.0
        ahead[live] = ((at[live] + 1) * (float(1 << 31) / draw)).astype(np.int64)
        live = live[ahead[live] < shards]
    return at


def jump_shard(key: Column, shards: int) -> Column:
    """The jump hash as a column; only the key crosses to Python."""

    @pandas_udf("int")
    def udf(keys: pd.Series) -> pd.Series:
        return pd.Series(jump(keys.to_numpy(np.int64), shards).astype(np.int32))

    return udf(F.coalesce(key.cast("bigint"), F.lit(0).cast("bigint")))


def assign(docs: DataFrame, shards: int = 24, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot and grown_shard (with one shard more) of each document.

    Slots run from 0 in each shard without gaps: a shard is dealt into ``PIECES`` by
    a hash of the key, rows are numbered within a piece, and the pieces' counts
    (at most shards * PIECES numbers) give each piece its offset.
    """
    body = F.col(f"`{text_col}`")
    rows = docs.select(
        F.col(f"`{id_col}`").alias("doc_id"),
        (F.coalesce(F.octet_length(body), F.lit(0)) + 8).cast("bigint").alias("size"),
        F.crc32(F.coalesce(body, F.lit("")).cast("binary")).alias("text_crc32"),
        F.lit("key").alias("law"),
    )
    piece = F.pmod(F.xxhash64("doc_id"), F.lit(PIECES)).cast("int").alias("piece")
    placed = rows.select("*", jump_shard(F.col("doc_id"), shards).alias("shard"), jump_shard(F.col("doc_id"), shards + 1).alias("grown_shard"), piece)
    counts = narrow(docs, id_col).toDF("doc_id").select(jump_shard(F.col("doc_id"), shards).alias("shard"), piece).groupBy("shard", "piece").count()
    before = Window.partitionBy("shard").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("shard", "piece", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("before"))
    within = F.row_number().over(Window.partitionBy("shard", "piece").orderBy("doc_id", "text_crc32"))
    return (
        placed.withColumn("nth", within)
        .join(F.broadcast(offsets), ["shard", "piece"])
        .select("doc_id", "size", "text_crc32", "law", "shard", (F.col("before") + F.col("nth") - 1).cast("bigint").alias("slot"), "grown_shard")
    )


def write_shards(docs: DataFrame, path: str, shards: int = 24, id_col: str = "doc_id") -> None:
    """Write whole documents as Parquet, one folder per shard; rows of a shard are spread over several tasks."""
    spread = F.pmod(F.xxhash64(F.col(f"`{id_col}`")), F.lit(16))
    sharded = docs.withColumn("shard", jump_shard(F.col(f"`{id_col}`"), shards))
    sharded.repartition("shard", spread).write.partitionBy("shard").parquet(path)
