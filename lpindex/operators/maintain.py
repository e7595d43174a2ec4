"""Keeping the index in step with a changing log.

A class keeps its extent whenever the labels that can stand before it in required paths stay the same.  So only
classes whose children changed, and new ones, are recomputed, over the edges with their last labels; the others are
carried over.  Summary edges are replaced where they touch a changed class.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lpindex.functions.paths import Path
from lpindex.operators.cells import Cells
from lpindex.operators.index import EPSILON, Automaton, CellIndex, PathIndex, Share, _root, class_cells, moves, push, reached_classes, stored
from lpindex.sources.graph import Graph
from lpindex.storage import cut


def children(required) -> dict[Path, frozenset[str]]:
    """For each member, the labels that prolong it to the left within the set."""
    own: dict[Path, set[str]] = {p: set() for p in required}
    for p in required:
        if len(p) > 1:
            own[p[1:]].add(p[0])
    return {p: frozenset(x) for p, x in own.items()}


def diff(old, new) -> tuple[set[Path], set[Path], set[Path]]:
    """Added, removed, and changed members (kept, but with other children)."""
    a, b = children(old), children(new)
    return set(b) - set(a), set(a) - set(b), {p for p in a.keys() & b.keys() if a[p] != b[p]}


def restricted(edges: DataFrame, automaton: Automaton, labels: list[str]) -> DataFrame:
    """``push`` for the edges with these labels only.  Walks back K - 1 steps by semi joins, then forward on what was met."""
    spark = edges.sparkSession
    last = edges.where(F.col("label").isin(labels))
    need = [last.select(F.col("src").alias("nid")).distinct()]
    for _ in range(automaton.longest - 1):
        need.append(cut(edges.join(need[-1].withColumnRenamed("nid", "dst"), "dst", "left_semi").select(F.col("src").alias("nid")).distinct()))
    root = _root(spark)
    at = root
    for k in range(len(need) - 1, -1, -1):
        into = edges.join(need[k].withColumnRenamed("nid", "dst"), "dst", "left_semi")
        if k == len(need) - 1:  # as far back as counts: the label alone decides
            fresh = into.join(F.broadcast(automaton.label_classes(spark)), "label").select(F.col("dst").alias("nid"), F.col("label_class").alias("class_id"))
        else:
            fresh = push(into, at, automaton).select(F.col("dst").alias("nid"), F.col("to_class").alias("class_id"))
        at = cut(fresh.distinct().union(root))
    return push(last, at, automaton)


def update(index: PathIndex, graph: Graph, required, counts: dict[Path, int] | None = None, most_parts: int = 8) -> tuple[PathIndex, dict]:
    """The index for the new required paths, and what it took.

    Classes keep their numbers, so stored extents stay where they are: only those of changed and new classes are written,
    beside them, and dropped or changed classes are filtered out of what was there.  After ``most_parts`` updates all is written anew.
    ``rows_written`` of the report is what a rebuild's ``rows_all`` compares with.
    """
    old, new = index.automaton, Automaton(required, index.automaton)
    added, removed, changed = diff(old.required(), new.required())
    redo = added | changed
    report = {"added": len(added), "removed": len(removed), "changed": len(changed), "kept": len(new.required()) - len(redo), "labels": len({p[-1] for p in redo}), "rows_written": 0}
    if not (added or removed or changed):
        return PathIndex(old, index.extents, index.summary, counts or index.counts, index.parts), report
    if isinstance(index, CellIndex):
        return _update_cells(index, graph, new, redo, counts), report
    spark = graph.spark
    gone = sorted(old.ids[p] for p in removed | changed)
    kept = index.extents.where(~F.col("class_id").isin(gone)) if gone else index.extents
    labels, ids, parts = sorted({p[-1] for p in redo}), sorted(new.ids[p] for p in redo), index.parts
    extents = kept
    if labels:
        moved = cut(restricted(graph.edges, new, labels).where(F.col("to_class").isin(ids)))
        fresh = stored(moved.select(F.col("label").alias("last_label"), F.col("to_class").alias("class_id"), "src", "dst"))
        report["rows_written"] = fresh.count()
        extents, parts = kept.unionByName(fresh), parts + 1
    if parts >= most_parts:
        extents, parts = stored(extents), 0
    # Where a class was redone, edges out of it and into it are counted anew; the others keep their counts.
    stay = [EPSILON, *[new.ids[p] for p in new.required() if p not in redo]]
    same = index.summary.where(F.col("from_class").isin(stay) & F.col("to_class").isin(stay))
    nodes = lambda rows: rows.select(F.col("dst").alias("nid"), "class_id").distinct()
    touched = same.limit(0)
    if labels:
        heads = nodes(fresh)
        # Only nodes that edges with the affected labels leave matter for the edges into redone classes.
        last = graph.edges.where(F.col("label").isin(labels))
        others = nodes(kept).union(_root(spark)).join(last.select(F.col("src").alias("nid")).distinct(), "nid", "left_semi")
        back = push(last, others, new).where(F.col("to_class").isin(ids))
        touched = push(graph.edges, heads, new).unionByName(back).groupBy("from_class", "label", "to_class").agg(F.count(F.lit(1)).alias("n_edges"))
    summary = cut(same.unionByName(touched))
    return collect(PathIndex(new, extents, summary, counts or {}, parts)), report


def _update_cells(index: CellIndex, graph: Graph, new: Automaton, redo: set[Path], counts: dict[Path, int] | None) -> CellIndex:
    """Kept classes go by the cells they have; those of added and changed ones are told anew, and so are summary edges that touch them."""
    again = frozenset(new.ids[p] for p in redo)
    stay = frozenset(new.ids[p] for p in new.required() if p not in redo)
    shares = [Share(s.told, s.automaton, stay if s.own is None else s.own & stay) for s in index.shares]
    fresh = class_cells(graph, new, index.shares[-1]) if redo else None
    if fresh is not None:
        shares.append(Share(fresh.told, new, again))

    def rows() -> list[tuple[int, str, int, int]]:
        kept = [r for r in index.summary_rows() if {r[0], r[2]} <= stay | {EPSILON}]
        return kept + [r for r in moves(fresh) if r[0] in again or r[2] in again] if fresh is not None else kept

    return CellIndex(new, shares, rows, graph, counts)


def collect(index: PathIndex) -> PathIndex:
    """Drops classes that the root doesn't reach in the summary, and their edges."""
    seen = reached_classes(index.summary_rows())
    dead = sorted(i for p, i in index.automaton.ids.items() if p and i not in seen)
    if dead:
        index.extents = index.extents.where(~F.col("class_id").isin(dead))
        index.summary = index.summary.where(~F.col("from_class").isin(dead))
        index.__dict__.pop("_summary_rows", None)
    return index


def violations(index: PathIndex, graph: Graph) -> tuple[DataFrame, DataFrame]:
    """Both are empty for a sound index: data edges without a class, and label pairs of the summary that no data path has."""
    uncovered = graph.edges.select("src", F.col("label").alias("last_label"), "dst").join(index.extents, ["src", "last_label", "dst"], "left_anti")
    spark, paths = index.spark, index.automaton.paths
    pairs = spark.createDataFrame(sorted({(paths[a][-1], x) for a, x, _, _ in index.summary_rows() if a != EPSILON}), "l1 string, l2 string")
    real = label_pairs(graph)
    return uncovered, pairs.join(F.broadcast(real), ["l1", "l2"], "left_anti")


def violation_counts(index: CellIndex, graph: Graph) -> tuple[int, int]:
    """The numbers of both, by cells; the data's label pairs come from cells of last labels, which don't depend on the index."""
    share, paths = index.shares[0], index.automaton.paths
    uncovered = sum(c.n for c in share.cells.counts if c.target is None or not share.of(c.target))
    last = Cells(graph.stars, frozenset([""]), lambda own, c, x: frozenset([x]), lambda a, b: a | b)
    real = {(x, c.label) for c in last.counts if c.source is not None for x in last.payloads[c.source]}
    pairs = {(paths[a][-1], x) for a, x, _, _ in index.summary_rows() if a != EPSILON}
    return uncovered, len(pairs - real)


def label_pairs(graph: Graph) -> DataFrame:
    """The label paths of length two: the skeleton that the seed index extends by extents."""
    into = graph.edges.select(F.col("dst").alias("nid"), F.col("label").alias("l1")).distinct()
    out = graph.edges.select(F.col("src").alias("nid"), F.col("label").alias("l2")).distinct()
    return into.join(out, "nid").select("l1", "l2").distinct()
