"""Streams of events: edges as they come, windowed counts, the previous vector of each user, upkeep of lists."""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from nearpattern.sources.graph import KINDS, PREDICATES, TAG

EVENT_SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def read_event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def event_edges(events: DataFrame) -> DataFrame:
    """s, p, o, ts, event_id of each event."""
    kind = F.lit(None).cast("bigint")
    for name in ("view", "click", "purchase", "signup", "error"):
        kind = F.when(F.col("event_type") == name, F.lit(PREDICATES[name]).cast("bigint")).otherwise(kind)
    vec = F.from_json("props", "k bigint")["k"]
    return events.select((F.lit(KINDS["user"] * TAG) + F.col("user_id")).alias("s"), kind.alias("p"), (F.lit(KINDS["vec"] * TAG) + vec).alias("o"), "ts", "event_id").where("p is not null and o is not null")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event once; state is dropped once an event is later than ``late``."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def windowed_counts(events: DataFrame, length: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """start, event_type, n in tumbling (or sliding) windows; on a stream late events beyond the watermark are left out."""
    timed = events.withWatermark("ts", late) if events.isStreaming else events
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return timed.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """start, user_id, n of the sessions of each user."""
    timed = events.withWatermark("ts", late) if events.isStreaming else events
    return timed.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def _previous(key: tuple[Any, ...], frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    last = state.get[0] if state.exists else None
    rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
    out = []
    for o in rows["o"]:
        if last is not None and last != o:
            out.append((last, o))
        last = int(o)
    state.update((last,))
    yield pd.DataFrame(out, columns=["s", "o"])


def next_vectors(events: DataFrame) -> DataFrame:
    """s, o: the vector before and the vector of each view or purchase of a user, kept across batches.

    Within a batch events are put in order; between batches they must come in order.
    """
    chosen = event_edges(events).where(F.col("p").isin(PREDICATES["view"], PREDICATES["purchase"]))
    return chosen.groupBy("s").applyInPandasWithState(_previous, "s bigint, o bigint", "last bigint", "append", GroupStateTimeout.NoTimeout)


def watched(events: DataFrame, near: DataFrame, k: int, watch: list[int]) -> DataFrame:
    """Events whose vector is among the k nearest of a watched vector: a stream joined with a static relation."""
    lists = near.where((F.col("rank") <= k) & F.col("u").isin(watch)).select(F.col("u").alias("watched"), F.col("v").alias("o"))
    return event_edges(events).join(lists, "o")


def insert_vectors(knn: DataFrame, known: DataFrame, fresh: DataFrame, k: int) -> DataFrame:
    """Lists after new vectors came: theirs, and the old ones in which a new vector is nearer than the last.

    knn: (u, rank, v, dist); known, fresh: (u, x). New against all only; old lists are merged, not rebuilt.
    """
    from nearpattern.operators.knn import _merged, knn_join

    everything = known.union(fresh)
    theirs = knn_join(fresh, everything, "u", "x", k, exclude_self=True)
    into_old = knn_join(known, fresh, "u", "x", k)
    return _merged(knn.drop("rank").union(into_old.drop("rank")), k).union(theirs.select("u", "rank", "v", "dist"))


def upkeep(path: str, k: int):
    """A foreachBatch function that inserts a batch of (u, x) into the versions kept under ``path``.

    Each batch writes a version directory of its own before the pointer moves, so a batch that is repeated writes the same version again.
    """

    def merge(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        old = f"{path}/v{batch_id - 1}"
        vectors, lists = f"{old}/vectors", f"{old}/lists"
        fresh = batch.select("u", "x")
        if batch_id == 0:
            known = fresh.limit(0)
            knn = spark.createDataFrame([], "u bigint, rank int, v bigint, dist double")
        else:
            known, knn = spark.read.parquet(vectors), spark.read.parquet(lists)
        new = f"{path}/v{batch_id}"
        insert_vectors(knn, known, fresh, k).write.mode("overwrite").parquet(f"{new}/lists")
        known.union(fresh).write.mode("overwrite").parquet(f"{new}/vectors")

    return merge


