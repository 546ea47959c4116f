"""Frames that several stages of a method read, and sides that are small enough to send everywhere."""

from __future__ import annotations

import tempfile
import uuid

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows up to which a side is broadcast; above, the join is shuffled.
BROADCAST_ROWS = 200_000

_held: list[DataFrame] = []


def hold(df: DataFrame) -> DataFrame:
    """Keep a frame of pruned rows (never whole tables) in memory or on disk until ``let_go``."""
    _held.append(df.persist(StorageLevel.MEMORY_AND_DISK))
    return df


def let_go() -> None:
    """Release what earlier calls hold; a result that is read later computes it again."""
    while _held:
        _held.pop().unpersist()


def everywhere(df: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` with a broadcast hint if it has ``most`` rows or fewer, counted first."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share.  Only a local master may do without one that is configured."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    return found or f"{tempfile.gettempdir()}/skcover-shared"


_settled: list[str] = []


def settle(df: DataFrame) -> DataFrame:
    """``df`` written to the shared folder and read back: for loops, whose plans would grow with every round."""
    path = f"{shared_folder(df.sparkSession)}/skcover/settled-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _settled.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Remove the tables that ``settle`` wrote in this process, once no result is read from them any more."""
    while _settled:
        place = spark._jvm.org.apache.hadoop.fs.Path(_settled.pop())
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
