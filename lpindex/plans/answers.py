"""Results of query sets: one row a query, counted once for each different question."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def keys_of(queries: list[tuple]) -> tuple[dict[tuple, int], list[tuple[int, int]]]:
    """Different questions by number, and the number of each query's question."""
    asked: dict[tuple, int] = {}
    return asked, [(q, asked.setdefault(tuple(x), len(asked))) for q, *x in queries]


def tally(nodes: DataFrame, key: str) -> DataFrame:
    """(key, n, c): the number of nodes and a checksum of them."""
    return nodes.groupBy(key).agg(F.count(F.lit(1)).alias("n"), F.sum(F.pmod("nid", F.lit(1_000_003))).alias("c"))


def counted(spark: SparkSession, queries: list[tuple[int, int]], found: DataFrame | None) -> DataFrame:
    """(qid, n_results, checksum) for queries (qid, key), those without results included, from counts by key."""
    every = spark.createDataFrame(queries, "qid long, key int")
    zero = F.lit(0).cast("long")
    if found is None:
        return every.select("qid", zero.alias("n_results"), zero.alias("checksum"))
    return every.join(found, "key", "left").select("qid", F.coalesce("n", zero).cast("long").alias("n_results"), F.coalesce("c", zero).cast("long").alias("checksum"))
