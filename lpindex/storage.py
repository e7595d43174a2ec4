"""Durable intermediate tables: loops cut their lineage with Parquet in the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

#: Rows of a driver-made table that may be broadcast; larger ones are joined as the optimizer sees fit.
MOST_BROADCAST = 200_000
#: Jobs for small results that run side by side.
AT_ONCE = 8
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, or a folder of our own where it is unset (local mode only)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="lpindex-")
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


@contextmanager
def cleaned(spark: SparkSession):
    """What runs inside removes its shuffle files when it ends."""
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(_CLEANUP, before) if before is not None else spark.conf.unset(_CLEANUP)


class TooMany(ValueError):
    """More than the driver holds."""


def collected(df: DataFrame, most: int = 1_000_000) -> list[Row]:
    """The rows of a small table on the driver; its shuffle files go."""
    with cleaned(df.sparkSession):
        rows = df.limit(most + 1).collect()
    if len(rows) > most:
        raise TooMany(f"more than {most} rows for the driver")
    return rows


def all_collected(frames: list[DataFrame], most: int = 1_000_000) -> list[list[Row]]:
    """``collected`` for several small tables at once."""
    if not frames:
        return []
    with cleaned(frames[0].sparkSession), ThreadPoolExecutor(AT_ONCE) as pool:
        out = list(pool.map(lambda df: df.limit(most + 1).collect(), frames))
    if any(len(rows) > most for rows in out):
        raise TooMany(f"more than {most} rows for the driver")
    return out


def cut(df: DataFrame, by: str | None = None) -> DataFrame:
    """``df``, computed once, kept in the shared folder (a directory for each value of ``by``) and read from there: safe when executors are lost."""
    path = f"{shared_dir(df.sparkSession)}/c-{uuid.uuid4().hex}"
    with cleaned(df.sparkSession):
        (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path).select(*df.columns)


def small(rows: list[tuple], schema: str, spark: SparkSession) -> DataFrame:
    """A driver-made table, to be broadcast as long as it is small."""
    out = spark.createDataFrame(rows, schema)
    return F.broadcast(out) if len(rows) <= MOST_BROADCAST else out
