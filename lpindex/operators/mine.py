"""Required paths from a query log: support, counting in one scan, level-wise counting, and thresholds."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lpindex.functions.paths import Path, contains_col, subpaths, subpaths_col

#: Required paths are a driver-side set; beyond this many, the threshold is too low for an index.
MOST = 200_000


def support(queries: DataFrame, path: Path) -> float | None:
    """The share of queries that have ``path`` as a subpath; None for an empty log."""
    held = contains_col(F.col("steps"), F.array(*[F.lit(x) for x in path]))
    return queries.agg(F.avg(F.when(held, 1).otherwise(0)).alias("s")).first()["s"]


def count_subpaths(queries: DataFrame) -> DataFrame:
    """(path, n): in how many queries each contiguous subpath occurs; one scan, one shuffle after partial counts."""
    return queries.select(F.explode(subpaths_col(F.col("steps"))).alias("path")).groupBy("path").agg(F.count(F.lit(1)).alias("n"))


def threshold(total: int, min_sup) -> int:
    """The least count that reaches the support, in decimal arithmetic."""
    exact = Decimal(str(min_sup)) * total
    return max(1, int(exact.to_integral_value(rounding="ROUND_CEILING")))


def required_paths(counts: DataFrame, total: int, min_sup, labels: list[str]) -> dict[Path, int]:
    """All labels, and the frequent paths over them, with their counts.  Closed under subpaths."""
    known = set(labels)
    rows = counts.where((F.col("n") >= threshold(total, min_sup)) | (F.size("path") == 1)).limit(MOST + 1).collect()
    if len(rows) > MOST:
        raise ValueError(f"more than {MOST} frequent paths: raise the support")
    found = {tuple(r["path"]): r["n"] for r in rows}
    out = {(x,): found.get((x,), 0) for x in labels}
    out |= {p: n for p, n in found.items() if len(p) > 1 and known.issuperset(p)}
    # Sketched or decayed counts may break closure; exact ones can't.
    return {p: n for p, n in out.items() if all(q in out for q in subpaths(p))}


def mine(queries: DataFrame, min_sup, labels: list[str]) -> dict[Path, int]:
    return required_paths(count_subpaths(queries), queries.count(), min_sup, labels)


def levelwise(queries: DataFrame, min_sup) -> DataFrame:
    """(path, n) of the frequent paths, level by level: a path is counted only if both its parts one shorter are frequent."""
    least, level, out, length = threshold(queries.count(), min_sup), None, None, 1
    while True:
        parts = queries.select("qid", F.explode(subpaths_col(F.col("steps"))).alias("path")).where(F.size("path") == length)
        if level is not None:
            for at, name in ((1, "front"), (2, "back")):
                parts = parts.join(F.broadcast(level.select(F.col("path").alias(name))), F.slice("path", at, length - 1) == F.col(name), "left_semi")
        counted = parts.groupBy("path").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)
        rows = counted.limit(MOST + 1).collect()
        if len(rows) > MOST:
            raise ValueError(f"more than {MOST} frequent paths of {length} labels: raise the support")
        if not rows:
            return out if out is not None else counted
        level = queries.sparkSession.createDataFrame(rows, "path array<string>, n long")
        out, length = level if out is None else out.union(level), length + 1


def gapped(queries: DataFrame, min_sup: float) -> DataFrame:
    """(path, n) by classical sequential-pattern mining, which allows gaps: the contrast to contiguous counting."""
    from pyspark.ml.fpm import PrefixSpan

    data = queries.select(F.transform("steps", lambda x: F.array(x)).alias("sequence"))
    found = PrefixSpan(minSupport=min_sup, maxPatternLength=10).findFrequentSequentialPatterns(data)
    return found.where(F.forall("sequence", lambda x: F.size(x) == 1)).select(F.flatten("sequence").alias("path"), F.col("freq").alias("n"))
