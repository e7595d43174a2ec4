"""HTML pages as trees.

Comments and the bodies of ``script`` and ``style`` are dropped, an end tag closes the nearest open element
of its name (none: it is ignored), no end tags are implied, void elements have no children.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed by the HTML standard.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
_RAW = re.compile(r"(?is)<!--.*?(?:-->|$)|(<(script|style)\b[^>]*>).*?(</\2\s*>|$)")
_TAG = re.compile(r"<(/?)([A-Za-z][A-Za-z0-9-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>")
_ATTR = re.compile(r"([A-Za-z_:][-A-Za-z0-9_:.]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
PAGE, TOPIC, WIDTH = 13, 14, 1 << 20


def parse(html: str) -> list[tuple[int, int, str, str | None]]:
    """(parent token, token, label, value): elements, and attributes with values; the page is token 0."""
    out, stack, n = [], [(0, "")], 0
    for m in _TAG.finditer(_RAW.sub(lambda x: (x[1] or "") + (x[3] or ""), html)):
        end, name, rest = m[1], m[2].lower(), m[3]
        if end:
            at = next((i for i in range(len(stack) - 1, 0, -1) if stack[i][1] == name), 0)
            del stack[at or len(stack) :]
            continue
        n += 1
        own = n
        out.append((stack[-1][0], own, name, None))
        for a in _ATTR.finditer(rest.rstrip("/")):
            n += 1
            out.append((own, n, "@" + a[1].lower(), a[2] or a[3] or a[4] or ""))
        if name not in VOID and not rest.endswith("/"):
            stack.append((own, name))
    if n >= WIDTH:
        raise ValueError(f"a page has {n} nodes; ids have room for {WIDTH}")
    return out


def nodes(pages: DataFrame) -> DataFrame:
    """(page_id, parent, token, label, value) of all pages."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 200):
                part = batch.slice(lo, 200)
                rows = [(p, *x) for p, h in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True) if h for x in parse(h)]
                cols = list(zip(*rows, strict=True)) or [()] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()), strict=True)], names=["page_id", "parent", "token", "label", "value"])

    return pages.select("page_id", "html").mapInArrow(run, "page_id long, parent long, token long, label string, value string")


def web(spark: SparkSession, sf_dir: str, graph: bool) -> tuple[DataFrame, DataFrame]:
    """Edges and values of the web families; with ``graph``, links meet in topics that point back to their pages."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    found = nodes(pages)
    ident = lambda key, slot, code: ((key * 32) + slot) * 16 + code
    of = lambda token: ident(F.col("page_id") * WIDTH + F.col(token), 0, PAGE)
    root = F.lit(0).cast("long")
    top = pages.select(root.alias("src"), F.lit("page").alias("label"), ident(F.col("page_id") * WIDTH, 0, PAGE).alias("dst"), F.lit("child").alias("kind"))
    inner = found.select(of("parent").alias("src"), "label", of("token").alias("dst"), F.when(F.col("value").isNull(), "child").otherwise("attr").alias("kind"))
    values = found.where("value is not null").select(of("token").alias("nid"), "value")
    edges = top.unionByName(inner)
    if graph:
        links = found.where("label = '@href'").select("page_id", "value", (F.col("page_id") * WIDTH + F.col("token")).alias("key"), of("token").alias("at"))
        topics = links.groupBy("value").agg(F.min("key").alias("first"))
        placed = links.join(topics, "value").withColumn("topic", ident(F.col("first"), 0, TOPIC)).withColumn("back", ident(F.col("first"), 16, TOPIC))
        edge = lambda df, src, label, dst, kind: df.select(src.alias("src"), F.lit(label).alias("label"), F.col(dst).alias("dst"), F.lit(kind).alias("kind"))
        once = placed.select("topic", "back").distinct()
        edges = edges.unionByName(edge(once, root, "topic", "topic", "child")).unionByName(edge(placed, F.col("at"), "topic", "topic", "ref")).unionByName(edge(once, F.col("topic"), "@from", "back", "attr"))
        held = placed.select("back", ident(F.col("page_id") * WIDTH, 0, PAGE).alias("page")).distinct()
        edges = edges.unionByName(edge(held, F.col("back"), "page", "page", "ref"))
    return edges, values
