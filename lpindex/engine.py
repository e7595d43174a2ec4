"""The adaptive loop: collect queries, mine required paths, update the index; and saving it."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lpindex.operators import index as ix
from lpindex.operators import maintain, mine
from lpindex.sources.graph import Graph
from lpindex.storage import cut


class AdaptiveEngine:
    """Holds the counts of all subpaths logged so far, not the log: a batch adds its own counts, and nothing is mined twice."""

    def __init__(self, graph: Graph) -> None:
        self.graph = graph
        self.index = ix.seed(graph)
        self.counts: DataFrame | None = None
        self.total = 0
        self.labels = graph.labels()

    def observe(self, queries: DataFrame) -> None:
        """Adds logged queries (qid, steps)."""
        rows = cut(queries.select("qid", "steps"))
        self.total += rows.count()
        counts = mine.count_subpaths(rows)
        self.counts = cut(counts if self.counts is None else self.counts.unionByName(counts).groupBy("path").agg(F.sum("n").alias("n")))

    def refresh(self, min_sup) -> dict:
        """Brings the index up to date with the log so far; returns what changed."""
        if not self.total:
            return {"added": 0, "removed": 0, "changed": 0, "kept": len(self.labels), "labels": 0, "rows_written": 0}
        required = mine.required_paths(self.counts, self.total, min_sup, self.labels)
        self.index, report = maintain.update(self.index, self.graph, required, required)
        return report


def _files(spark: SparkSession, path: str):
    hadoop = spark._jvm.org.apache.hadoop.fs
    return hadoop.Path(path).getFileSystem(spark._jsc.hadoopConfiguration()), hadoop.Path


def exists(spark: SparkSession, path: str) -> bool:
    files, at = _files(spark, path)
    return files.exists(at(path))


def snapshots(spark: SparkSession, path: str) -> list[int]:
    """The numbers of the snapshots that are complete."""
    files, at = _files(spark, path)
    names = [x.getPath().getName() for x in files.globStatus(at(f"{path}/manifest-*.json")) or ()]
    return sorted(int(n[len("manifest-") : -len(".json")]) for n in names)


def save(index: ix.PathIndex, path: str, **facts) -> int:
    """Writes a snapshot: extents by last label, clustered by class.

    Its manifest (snapshot number and ``facts``, such as the threshold and the range of the log) is renamed into place
    last and never overwritten, so readers see an old snapshot or a new one, whole.
    """
    spark, name = index.spark, uuid.uuid4().hex
    index.extents.repartition("last_label", "class_id", F.pmod(F.xxhash64("src"), F.lit(ix.SPREAD))).sortWithinPartitions("last_label", "class_id", "src").write.partitionBy("last_label").parquet(f"{path}/{name}/extents")
    index.summary.coalesce(1).write.parquet(f"{path}/{name}/summary")
    rows = [(i, list(p), index.counts.get(p, 0)) for p, i in index.automaton.ids.items() if p]
    spark.createDataFrame(rows, "class_id int, path array<string>, n long").coalesce(1).write.parquet(f"{path}/{name}/required")
    index.extents.groupBy("class_id").agg(F.count(F.lit(1)).alias("rows")).coalesce(1).write.parquet(f"{path}/{name}/extent_stats")
    files, at = _files(spark, path)
    number = max(snapshots(spark, path), default=0) + 1
    draft = at(f"{path}/{name}/manifest.json")
    out = files.create(draft, False)
    out.write(json.dumps({"snapshot": name, "number": number, **facts}).encode())
    out.close()
    if not files.rename(draft, at(f"{path}/manifest-{number}.json")):
        raise RuntimeError(f"another writer has made snapshot {number} of {path}")
    return number


def load(spark: SparkSession, path: str, number: int | None = None) -> ix.PathIndex:
    """The last snapshot, or the one of a number."""
    number = max(snapshots(spark, path)) if number is None else number
    name = json.loads("".join(r["value"] for r in spark.read.text(f"{path}/manifest-{number}.json").collect()))["snapshot"]
    rows = {r["class_id"]: r for r in spark.read.parquet(f"{path}/{name}/required").collect()}
    counts = {tuple(r["path"]): r["n"] for r in rows.values()}
    paths = [(), *[tuple(rows[i]["path"]) if i in rows else None for i in range(1, max(rows, default=0) + 1)]]
    extents = spark.read.schema("last_label string, class_id int, src long, dst long").parquet(f"{path}/{name}/extents").select("last_label", "class_id", "src", "dst")
    return ix.PathIndex(ix.Automaton(counts, paths), extents, spark.read.parquet(f"{path}/{name}/summary"), counts)
