"""Helpers shared by the training-data operators: durable intermediate tables, skew-proof joins and
the Arrow bridge that hands whole texts to numpy code."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Keys with at least 1/HOT_SHARE of the rows count as hot; there are at most HOT_SHARE of them.
HOT_SHARE = 1000
#: Small tables have a file for each so many rows, not one for each shuffle partition.
FILE_ROWS = 8192
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one of our own where it is unset (local mode only)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="lpindex-")
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def table(df: DataFrame, most: int | None = None) -> DataFrame:
    """``df`` written as Parquet to the shared folder and read again: lineage ends here and survives lost executors.

    ``most``, where it is known, is a bound of the number of rows; fewer tasks write then, if there are more than the rows need.
    The write's shuffle files go when it ends and not whenever the driver collects garbage: nothing reads them after it.
    """
    spark = df.sparkSession
    schema = df.schema
    if most is not None:
        df = df.coalesce(max(1, -(-most // FILE_ROWS)))
    path = f"{shared_dir(spark)}/t-{uuid.uuid4().hex}"
    before = spark.conf.get(_CLEANUP, "false")
    spark.conf.set(_CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(_CLEANUP, before)
    return spark.read.schema(schema).parquet(path)


def forget(made: DataFrame) -> None:
    """Deletes the files of a ``table`` that nothing reads any more; other files are left alone."""
    spark = made.sparkSession
    for folder in {f.rsplit("/", 1)[0] for f in made.inputFiles()}:
        if re.search(r"/t-[0-9a-f]{32}$", folder):
            at = spark._jvm.org.apache.hadoop.fs.Path(folder)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Whole texts travel in batches of fewer rows than Spark's default: both ends hold a batch in memory."""
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch", "10000")) > rows:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def hot_keys(df: DataFrame, keys: list[str], share: int = HOT_SHARE) -> DataFrame:
    """The key values that hold at least 1/share of the rows of ``df`` (at most ``share`` of them, hence broadcastable)."""
    counts = df.groupBy(*keys).agg(F.count(F.lit(1)).alias("__n"))
    # One row per key remains; only keys that may be hot go on to be compared with the total.
    total = df.agg((F.count(F.lit(1)) / share).alias("__least"))
    return counts.join(F.broadcast(total), F.col("__n") >= F.greatest(F.col("__least"), F.lit(64))).select(*keys)


def skew_left_join(left: DataFrame, right: DataFrame, keys: list[str], share: int = HOT_SHARE, spots: int = 1 << 20) -> DataFrame:
    """left join of ``left`` with ``right`` (a stored table, at most one row a key) that no hot key of ``left`` can unbalance.

    Two branches: rows of hot keys meet their partner by a broadcast of at most ``share`` rows and aren't shuffled, nor
    are rows with a null key or without a partner, as far as a fixed number of hash classes tells; the others are joined by a shuffle.
    """
    extra = [c for c in right.columns if c not in keys]
    hot = table(hot_keys(left, keys, share))
    held = right.join(F.broadcast(hot), keys, "left_semi")
    spot = F.pmod(F.xxhash64(*keys), F.lit(spots))
    some = right.join(F.broadcast(hot.withColumn("__hot", F.lit(True))), keys, "left").where("__hot is null").select(spot.alias("__spot")).distinct()
    marked = left.join(F.broadcast(hot.withColumn("__hot", F.lit(True))), keys, "left").withColumn("__at", spot).join(F.broadcast(some), F.col("__at") == F.col("__spot"), "left")
    far = F.col("__hot").isNull() & F.col("__spot").isNotNull()
    for k in keys:
        far = far & F.col(k).isNotNull()
    near = marked.where(~far).select(*left.columns).join(F.broadcast(held), keys, "left")
    return near.select(*left.columns, *extra).unionByName(marked.where(far).select(*left.columns).join(right, keys, "left").select(*left.columns, *extra))


def packed(df: DataFrame, text: str) -> DataFrame:
    """``__row`` with all columns of ``df`` and ``__text``: no column's name can clash with an operator's own."""
    return df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("__row"), F.col(f"`{text}`").alias("__text"))


def clear(df: DataFrame, *names: str) -> DataFrame:
    """``df`` without input columns of these names: an operator's own results replace them."""
    low = {n.lower() for n in names}
    return df.drop(*[c for c in df.columns if c.lower() in low])


def slices(column: pa.Array, most: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of rows of a string column with about ``most`` bytes each (one row at least): first, end, bytes, offsets.

    Nulls are empty texts.  Texts are never cut; a longer text makes a run of its own.
    """
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if not (wide or pa.types.is_string(column.type) or pa.types.is_binary(column.type)):
        raise TypeError(f"text column has type {column.type}")
    n = len(column)
    if not n:
        return
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    if column.null_count:  # null slots may hold bytes
        ok = column.is_valid().to_numpy(zero_copy_only=False)
        if ((offsets[1:] > offsets[:-1]) & ~ok).any():
            column = column.fill_null("")
            yield from slices(column, most)
            return
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + most, "right")) - 1)
        hi = min(hi, n)
        yield lo, hi, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


def map_texts(df: DataFrame, text: str, fields: list[T.StructField], work: Callable[[np.ndarray, np.ndarray], dict], keep: list[str] | None = None) -> DataFrame:
    """One result row a text: the columns ``keep`` (all by default) and what ``work(bytes, offsets)`` returns by field name."""
    small_batches(df.sparkSession)
    kept = [c for c in (df.columns if keep is None else keep)]
    source = df.select(*[F.col(c) for c in kept], F.col(text).alias("__text"))
    schema = T.StructType([*source.drop("__text").schema.fields, *fields])
    names, types = [f.name for f in fields], None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_type

        types = [to_arrow_type(f.dataType) for f in fields]
        for batch in batches:
            texts = batch.column(batch.num_columns - 1)
            for lo, hi, data, offsets in slices(texts):
                got = work(data, offsets)
                part = batch.slice(lo, hi - lo)
                made = [x if isinstance(x, pa.Array) else pa.array(x, t) for x, t in ((got[k], t) for k, t in zip(names, types, strict=True))]
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], *made], names=[*part.schema.names[:-1], *names])

    return source.mapInArrow(run, schema)


def order_key(*columns: Column | str) -> Column:
    return F.struct(*columns)
