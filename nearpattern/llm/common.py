"""Shared folder, staged tables and size-checked broadcasts for the corpus operators."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import threading
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Most ids that a broadcast of one BIGINT column may hold (8 MB of values).
MAX_BROADCAST_IDS = 1_000_000


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``; a temporary one only where it is unset on one machine."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = tempfile.mkdtemp(prefix="nearpattern-")
        spark.conf.set("spark.checkpoint.dir", base)
        atexit.register(shutil.rmtree, base, ignore_errors=True)
    return base.rstrip("/")


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


class temporary:
    """Tables staged inside this context are deleted at its end, but for those kept."""

    _threads = threading.local()

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.paths = spark, []

    @staticmethod
    def open_ones() -> list[temporary]:
        """Those of this thread, so that queries of several threads don't delete each other's tables."""
        if not hasattr(temporary._threads, "open"):
            temporary._threads.open = []
        return temporary._threads.open

    def __enter__(self) -> temporary:
        temporary.open_ones().append(self)
        return self

    def keep(self, df: DataFrame) -> DataFrame:
        """Spare the tables that ``df`` reads."""
        read = df.inputFiles()
        self.paths = [p for p in self.paths if not any(p.rpartition("/")[2] in f for f in read)]
        return df

    def __exit__(self, *_: object) -> None:
        temporary.open_ones().remove(self)
        for p in self.paths:
            path = self.spark._jvm.org.apache.hadoop.fs.Path(p)
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def stage(df: DataFrame, tag: str, small: bool = False) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage and survives lost executors.

    With ``small`` the rows are rebalanced first, so that a table of a few MB is one
    file and not one for each partition; a large one still has many.
    """
    path = fresh_path(df.sparkSession, tag)
    if temporary.open_ones():
        temporary.open_ones()[-1].paths.append(path)
    (df.hint("rebalance") if small else df).write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Bound what one Arrow batch of whole texts can hold."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def narrow(df: DataFrame, *columns: str) -> DataFrame:
    """Only the columns an operator needs, so that extra columns can't clash with its own."""
    return df.select(*(F.col(f"`{c}`") for c in columns))


def semi_join(df: DataFrame, ids: DataFrame, column: str) -> DataFrame:
    """Rows of ``df`` whose ``column`` is among ``ids``; ``ids`` is broadcast only when counted small."""
    if ids.count() <= MAX_BROADCAST_IDS:
        ids = F.broadcast(ids)
    return df.join(ids, column, "left_semi")
