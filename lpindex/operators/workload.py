"""Deterministic query sets over a pool of label paths from the root."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lpindex.functions.paths import Path
from lpindex.operators.cells import on_paths, path_cells
from lpindex.sources.graph import ROOT, Graph
from lpindex.storage import collected, cut

MOST_PATHS = 100_000


def draw(qid: Column, salt: int) -> Column:
    """A pseudo-random number below 2**32, the same in every SQL engine."""
    return (qid * F.lit(2654435761) + F.lit(salt * 40503)) % F.lit(4294967296)


def root_label_paths(graph: Graph, depth: int | None = 8) -> DataFrame:
    """(path, n): label paths from the root and how many nodes they reach; in cyclic graphs each reference label at most once a path.

    Paths of at most ``depth`` labels; without a depth all of them, until no node is left.
    The frontier is one row for each distinct (path, node), so equal paths are followed once.
    """
    if on_paths(graph):
        cells, found = path_cells(graph), {}
        for c in cells.counts:
            for p in cells.payloads[c.target] if c.target is not None else ():
                if depth is None or len(p) <= depth:
                    found[p] = found.get(p, 0) + c.n
        return graph.spark.createDataFrame([(".".join(p), n) for p, n in found.items()], "path string, n long")
    edges = cut(graph.edges.select("src", "label", "dst"))
    at = edges.where(F.col("src") == ROOT).select(F.col("label").alias("path"), F.col("dst").alias("nid")).distinct()
    parts = []
    while depth is None or len(parts) < depth:
        at = cut(at)
        if parts and at.isEmpty():
            break
        parts.append(at.groupBy("path").agg(F.count(F.lit(1)).alias("n")))
        used = F.col("label").startswith("@") & F.array_contains(F.split("path", r"\."), F.col("label"))
        at = at.join(edges.withColumnRenamed("src", "nid"), "nid").where(~used).select(F.concat_ws(".", "path", "label").alias("path"), F.col("dst").alias("nid")).distinct()
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def pool(paths: DataFrame) -> list[str]:
    """The pool in byte order; it is a schema-like list, not data."""
    rows = [r["path"] for r in paths.select("path").distinct().limit(MOST_PATHS + 1).collect()]
    if len(rows) > MOST_PATHS:
        raise ValueError("too many label paths for a pool: bound the depth")
    return sorted(rows)


def family1(paths: list[str], n: int) -> list[tuple[int, Path]]:
    """Contiguous parts of pool paths, drawn by query number."""
    out = []
    for q in range(n):
        steps = tuple(paths[_h(q, 1) % len(paths)].split("."))
        start = _h(q, 2) % len(steps)
        out.append((q, steps[start : start + 1 + _h(q, 3) % (len(steps) - start)]))
    return out


def family1_log(graph: Graph, n: int, depth: int = 8, share: int = 5) -> DataFrame:
    """(qid, steps): every ``share``-th of the first n queries of family 1, drawn on the executors."""
    spark = graph.spark
    names = pool(root_label_paths(graph, depth))
    table = spark.createDataFrame(list(enumerate(names)), "at long, path string")
    drawn = spark.range(n).select(F.col("id").alias("qid")).where(F.col("qid") % share == 0).withColumn("at", draw(F.col("qid"), 1) % len(names))
    steps = F.split("path", r"\.")
    length = F.size(steps).cast("long")
    start = draw(F.col("qid"), 2) % length
    count = 1 + draw(F.col("qid"), 3) % (length - start)
    return drawn.join(F.broadcast(table), "at").select("qid", F.slice(steps, (start + 1).cast("int"), count.cast("int")).alias("steps"))


def _h(q: int, salt: int) -> int:
    return (q * 2654435761 + salt * 40503) % 4294967296


def family2(paths: list[str], n: int) -> list[tuple[int, str, str]]:
    """Two distinct labels of one pool path in their order, reference steps left out."""
    usable = []
    for path in paths:
        steps = [x for x in path.split(".") if not x.startswith("@")]
        pairs = [(a, b) for i, a in enumerate(steps) for b in steps[i + 1 :] if a != b]
        usable += [pairs] if pairs else []
    out = []
    for q in range(n):
        pairs = usable[_h(q, 4) % len(usable)]
        out.append((q, *pairs[_h(q, 5) % len(pairs)]))
    return out


def family3(graph: Graph, n: int, paths: DataFrame | None = None, leaves: list[str] | None = None) -> list[tuple[int, Path, str]]:
    """A value and a part of the path to it: the first n values in the order of a draw by node (a query set of stated size).

    ``leaves`` are the labels that values are taken from (all by default).
    """
    from lpindex.operators.baselines import root_paths

    if paths is None and on_paths(graph):
        cells = path_cells(graph)
        every = leaves if leaves is not None else graph.labels()
        at = cells.behind(every)
        names = {c: ".".join(max(cells.payloads[c])) for c in at}
        held = cells.edges(every, {c: [c] for c in at if leaves is None or names[c].rpartition(".")[2] in leaves}, value=True).where("value is not null and length(value) < 200")
        held = held.select(F.col("dst").alias("nid"), "value", "of")
    else:
        names = None
        held = graph.values.where("value is not null and length(value) < 200").join(root_paths(graph) if paths is None else paths, "nid")
        if leaves is not None:
            held = held.where(F.substring_index("path", ".", -1).isin(leaves))
    rows = collected(held.orderBy(draw(F.pmod("nid", F.lit(1_000_003)), 8), "nid").limit(n), n)
    out = []
    for q, r in enumerate(rows):
        steps = tuple((r["path"] if names is None else names[r["of"]]).split("."))
        out.append((q, steps[_h(q, 7) % len(steps) :], r["value"]))
    return out


def drift_log(graph_pool: list[str], events: DataFrame, week_shift: int) -> DataFrame:
    """A log from events: each is a query for a pool path; the popular region moves week by week."""
    spark = events.sparkSession
    table = spark.createDataFrame(list(enumerate(graph_pool)), "at long, path string")
    code = F.element_at(F.create_map(*[x for i, t in enumerate(("view", "click", "purchase", "scroll", "search")) for x in (F.lit(t), F.lit(i))]), F.col("event_type"))
    week = F.floor(F.datediff("ts", F.lit("2024-01-01").cast("date")) / 7)
    k = F.coalesce(F.get_json_object("props", "$.k").cast("long"), F.lit(0))
    at = F.pmod((k % 7) * 31 + F.coalesce(code, F.lit(5)) * 7 + week * week_shift, F.lit(len(graph_pool)))
    return events.select("event_id", "user_id", "ts", week.alias("week"), at.cast("long").alias("at")).join(F.broadcast(table), "at").select(F.col("event_id").alias("qid"), "user_id", "ts", "week", F.split("path", r"\.").alias("steps"))
