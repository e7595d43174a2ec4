"""The query log as a stream: windowed supports, replays dropped, and refreshes of the index batch by batch."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lpindex.engine import AdaptiveEngine, exists
from lpindex.functions.paths import subpaths_col


def clean(log: DataFrame, late: str = "1 hour") -> DataFrame:
    """Event time with a watermark; entries that come twice within it count once."""
    return log.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["qid"])


def support_by_window(log: DataFrame, size: str = "7 days", slide: str | None = None) -> DataFrame:
    """(window_start, path, n) for tumbling or sliding windows; batch and stream alike."""
    span = F.window(F.col("ts").cast("timestamp"), size, slide or size)
    paths = log.select(span.alias("w"), F.explode(subpaths_col(F.col("steps"))).alias("p"))
    return paths.groupBy("w", F.array_join("p", ".").alias("path")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("window_start"), "path", "n")


def sessions(log: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Queries for each user session."""
    return log.groupBy(F.session_window(F.col("ts").cast("timestamp"), gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("session_start"), F.col("w.end").alias("session_end"), "n")


def hit_rate(log: DataFrame, required: DataFrame) -> DataFrame:
    """Whether each query is a required path as a whole: a stream joined to the small table of classes (class_id, path)."""
    return log.withColumn("path", F.array_join("steps", ".")).join(F.broadcast(required.select("path", "class_id")), "path", "left").select("qid", "ts", "path", F.col("class_id").isNotNull().alias("direct_hit"))


def view_to_purchase(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Views and purchases of one user at most ``within`` apart: an interval join of two streams."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", within)
    view = timed.where("event_type = 'view'").select(F.col("user_id").alias("v_user"), F.col("event_id").alias("view_id"), F.col("ts").alias("v_ts"))
    buy = timed.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), "ts")
    near = (F.col("user_id") == F.col("v_user")) & (F.col("v_ts") < F.col("ts")) & (F.col("v_ts") >= F.col("ts") - F.expr(f"interval {within}"))
    return buy.join(view, near).select("user_id", "purchase_id", "view_id")


def refresher(engine: AdaptiveEngine, min_sup, told: Callable[[int, dict], None] | None = None, folder: str | None = None) -> Callable[[DataFrame, int], None]:
    """For ``foreachBatch``: each batch of the log is observed once, by its number, and the index refreshed.

    With ``folder``, the batches are kept there, one directory each.  After a restart those that are complete are observed
    again from there before anything else, and a batch that comes again changes nothing.
    """
    done: set[int] = set()
    spark = engine.graph.spark
    if folder is not None and exists(spark, folder):
        held = spark.read.option("basePath", folder).parquet(f"{folder}/batch=*")
        done |= {r["batch"] for r in held.select("batch").distinct().collect() if exists(spark, f"{folder}/batch={r['batch']}/_SUCCESS")}
        if done:
            engine.observe(held.where(F.col("batch").isin(sorted(done))).select("qid", "steps"))
            engine.refresh(min_sup)

    def run(batch: DataFrame, number: int) -> None:
        if number in done:
            return
        rows = batch.select("qid", "steps")
        if folder is not None:
            rows.write.mode("overwrite").parquet(f"{folder}/batch={number}")
            rows = spark.read.schema(rows.schema).parquet(f"{folder}/batch={number}")
        engine.observe(rows)
        report = engine.refresh(min_sup)
        done.add(number)
        if told:
            told(number, report)

    return run
