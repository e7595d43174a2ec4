"""Tables as rooted, edge-labelled graphs: ``edges(src, label, dst, kind)`` and ``values(nid, value)``.

Node 0 is the root.  Labels of attribute edges start with ``@``; a reference edge carries the label of its target.
"""

from __future__ import annotations

import re
import uuid
from functools import cached_property, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lpindex.sources import dom, families
from lpindex.sources.stars import Stars
from lpindex.storage import cut

ROOT = 0


class Graph:
    """``edges`` is a table, or what makes it when it is first asked for; ``stars`` are the rules of families that have them."""

    def __init__(self, edges, values: DataFrame, name: str = "", stars: Stars | None = None) -> None:
        self._edges, self.values, self.name, self.stars = edges, values, name, stars

    @cached_property
    def edges(self) -> DataFrame:
        return self._edges if isinstance(self._edges, DataFrame) else self._edges()

    @property
    def spark(self) -> SparkSession:
        return self.values.sparkSession

    @cached_property
    def by_rules(self) -> bool:
        """Whether states of nodes can be told by the rules, without the edges as a table."""
        return self.stars is not None and self.stars.sound

    def nodes(self) -> DataFrame:
        """All nodes; every one but the root has an incoming edge."""
        return self.edges.select(F.col("dst").alias("nid")).union(self.spark.range(1).select(F.lit(ROOT).cast("long").alias("nid"))).distinct()

    def values_at(self, label: str) -> DataFrame:
        """Values of the nodes that edges with this label lead to; of all nodes where rules don't tell."""
        if not self.by_rules:
            return self.values
        rules = [r for r in self.stars.rules if r.value and label in self.stars.labels[r]]
        parts = [self.stars.scan(r.table).where(r.where).where(F.expr(r.label) == label).select(F.expr(r.dst).alias("nid"), F.expr(r.value).cast("string").alias("value")) for r in rules]
        return reduce(DataFrame.unionByName, parts) if parts else self.values.limit(0)

    def labels(self) -> list[str]:
        """The label alphabet: a schema, not data.  Beyond 100,000 labels this isn't a label graph any more."""
        if self.stars is not None:
            return sorted({x for found in self.stars.labels.values() for x in found})
        found = [r.label for r in self.edges.select("label").distinct().limit(100_001).collect()]
        if len(found) > 100_000:
            raise ValueError("more than 100,000 labels")
        return sorted(found)

    def unreachable(self) -> DataFrame:
        """Sources without an incoming edge: none in a rooted graph."""
        return self.edges.where(F.col("src") != ROOT).select("src").distinct().join(self.edges.select(F.col("dst").alias("src")).distinct(), "src", "left_anti")


def _scan(spark: SparkSession, sf_dir: str, table: str, by: str | None = None) -> DataFrame:
    """A rule's table or subquery, over views of the Parquet files that it names; rows of the one that has the column ``by`` are dealt out by it."""
    names = sorted(set(re.findall(r"\b(region|nation|customer|supplier|part|orders|lineitem|events|documents|labels|conversations)\b(?!\.)", table)))
    if table in names:
        return spark.read.parquet(f"{sf_dir}/{table}.parquet")
    tag = uuid.uuid4().hex[:8]
    for n in names:
        rows = spark.read.parquet(f"{sf_dir}/{n}.parquet")
        (rows.repartition(by) if by in rows.columns else rows).createOrReplaceTempView(f"v_{tag}_{n}")
    body = re.sub(r"\b(FROM|JOIN) (" + "|".join(names) + r")\b", rf"\1 v_{tag}_\2", table)
    out = spark.sql(f"SELECT * FROM {body} t")
    for n in names:
        spark.catalog.dropTempView(f"v_{tag}_{n}")
    return out


def load(spark: SparkSession, sf_dir: str, family: str) -> Graph:
    """One of the families of ``families.FAMILIES`` over the tables in ``sf_dir``.

    Where the edges are asked for, they are written once and read from there: every step of a query scans that table, not
    the rules' tables, and the optimizer can't multiply the rules by pushing semi joins into each.
    """
    if family in families.WEB:
        edges, values = dom.web(spark, sf_dir, family == "web_graph")
        return Graph(cut(edges), values, family)
    rules = families.rules_of(family, "CAST(get_json_object(props, '$.k') AS BIGINT)")
    scans: dict[str, DataFrame] = {}
    edges, values = [], []
    for r in rules:
        if r.table not in scans:
            scans[r.table] = _scan(spark, sf_dir, r.table)
        rows = scans[r.table].where(r.where)
        edges.append(rows.select(F.expr(r.src).alias("src"), F.expr(r.label).alias("label"), F.expr(r.dst).alias("dst"), F.lit(r.kind).alias("kind")))
        if r.value:
            values.append(rows.select(F.expr(r.dst).alias("nid"), F.expr(r.value).cast("string").alias("value")))
    union = lambda parts: reduce(DataFrame.unionByName, parts)
    return Graph(lambda: cut(union(edges)), union(values), family, Stars(spark, lambda t, by=None: scans[t] if by is None else _scan(spark, sf_dir, t, by), rules) if family in families.TRADE else None)


def from_rows(spark: SparkSession, edges: list[tuple], values: list[tuple] = ()) -> Graph:
    """A graph given as (src, label, dst) rows; for examples and tests.  Edges out of an attribute's node are references."""
    edges = list(edges)
    inner = {d for _, x, d in edges if x.startswith("@")}
    rows = [(s, x, d, "attr" if x.startswith("@") else "ref" if s in inner else "child") for s, x, d in edges]
    frame = spark.createDataFrame(rows, "src long, label string, dst long, kind string")
    return Graph(frame, spark.createDataFrame(list(values), "nid long, value string"), "rows")
