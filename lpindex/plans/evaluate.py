"""Answers to path queries: the nodes at which matching paths end."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lpindex.functions.paths import Path, PathQuery
from lpindex.operators.cells import Cells
from lpindex.operators.index import CellIndex, PathIndex
from lpindex.plans import planner
from lpindex.plans.answers import counted, keys_of, tally
from lpindex.sources.graph import ROOT
from lpindex.storage import collected, cut, small


def _extent(index: PathIndex, classes) -> DataFrame:
    """Extent rows of some classes: the last label is the stored directory, the class a filter inside it."""
    if isinstance(index, CellIndex):
        return index.rows_of(classes)
    labels = sorted({index.automaton.paths[c][-1] for c in classes})
    return index.extents.where(F.col("last_label").isin(labels) & F.col("class_id").isin(list(classes)))


def chain(index: PathIndex, path: Path, anchored: bool = False, first: int | None = None) -> DataFrame:
    """End nodes (nid) of a child-step path; a direct hit reads its extents and joins nothing, and cells tell ends without any join of extents.

    ``first``: the first so many in document order are asked for; others may be among them.
    """
    if isinstance(index, CellIndex):
        trie = PlanTrie(index, [(0, path)], anchored)
        wanted = {n for _, n in trie.ends}
        if not wanted:
            return index.spark.createDataFrame([], "nid long")
        met = TrieCells(index, trie)
        return met.cells.nodes({c: [0] for c in met.cells.behind({path[-1]}) if met.of(c) & wanted}, {path[-1]}, first).select("nid")
    steps = planner.plan(index.automaton, path, anchored).steps
    if not steps:
        return index.spark.createDataFrame([], "nid long")
    last = _extent(index, steps[0])
    if anchored:
        last = last.where(F.col("src") == ROOT)
    for classes in steps[1:]:
        last = _extent(index, classes).join(last.select(F.col("dst").alias("src")).distinct(), "src", "left_semi")
    return last.select(F.col("dst").alias("nid")).distinct()


def instances(index: PathIndex, path: Path) -> DataFrame:
    """All data paths, as node_0 ... node_n: inner joins of the prefixes' extents from the first label on."""
    a, out = index.automaton, None
    for i in range(1, len(path) + 1):
        classes = a.candidates(path[:i])
        step = _extent(index, classes).select(F.col("src").alias(f"node_{i - 1}"), F.col("dst").alias(f"node_{i}")).distinct()
        out = step if out is None else out.join(step, f"node_{i - 1}")
    return out.select(*[f"node_{i}" for i in range(len(path) + 1)])


class PlanTrie:
    """Plans of many queries as one trie, so that equal starts are evaluated once: steps (node, parent, depth, class), ends (query, node)."""

    def __init__(self, index: PathIndex, queries: list[tuple[int, Path]], anchored: bool = False) -> None:
        self.anchored = anchored
        nodes: dict[tuple, int] = {}
        self.steps: list[tuple[int, int, int, int]] = []
        self.ends: list[tuple[int, int]] = []
        for qid, path in queries:
            parent = 0
            for depth, classes in enumerate(planner.plan(index.automaton, path, anchored).steps, 1):
                if (parent, classes) not in nodes:
                    nodes[parent, classes] = len(nodes) + 1
                    self.steps += [(nodes[parent, classes], parent, depth, c) for c in classes]
                parent = nodes[parent, classes]
            if parent:
                self.ends.append((qid, parent))


def reached(index: PathIndex, trie: PlanTrie) -> list[DataFrame]:
    """(node, nid) of the trie's nodes that queries end in, depth by depth.

    Each depth reads the extents of its own classes only, and is kept only as far as plans go on.
    """
    spark, at, out = index.spark, None, []
    goes_on, ends = {s[1] for s in trie.steps}, {n for _, n in trie.ends}
    for d in range(1, max((s[2] for s in trie.steps), default=0) + 1):
        rows = [(n, p, c, n in goes_on, n in ends) for n, p, depth, c in trie.steps if depth == d]
        here = small(rows, "node int, parent int, class_id int, goes_on boolean, ends boolean", spark)
        met = _extent(index, {r[2] for r in rows}).select("class_id", "src", "dst").join(here, "class_id")
        if at is not None:
            met = met.join(at.where("goes_on").select(F.col("node").alias("parent"), F.col("nid").alias("src")), ["parent", "src"], "left_semi")
        at = met.select("node", "goes_on", "ends", F.col("dst").alias("nid")).distinct()
        if any(r[3] for r in rows):
            at = cut(at)
        out.append(at.where("ends").select("node", "nid"))
    return out


class TrieCells:
    """A trie of plans on an index over cells: the trie's nodes that each cell's nodes are reached in."""

    def __init__(self, index: CellIndex, trie: PlanTrie) -> None:
        self.index, self.by_class, self.anchored = index, {}, trie.anchored
        for node, parent, _, c in trie.steps:
            self.by_class.setdefault(c, []).append((node, parent))
        told = index.shares[0].told
        if len(index.shares) == 1 and told.on_paths:
            self.cells, self._along = told.cells, {}
            self.of = lambda c: frozenset().union(*(self._path(p) for p in self.cells.payloads[c]))
        else:
            a = index.automaton

            def step(own, c, label):
                classes, nodes = own.payloads[c]
                met = frozenset(a.step(i, label) for i in classes)
                return met, self._next(met, nodes, c == own.root)

            self.cells = Cells(index.graph.stars, (frozenset([0]), frozenset()), step, lambda x, y: (x[0] | y[0], x[1] | y[1]), lambda x: len(x[0]) + len(x[1]))
            self.of = lambda c: self.cells.payloads[c][1]

    def _next(self, classes, nodes, root: bool) -> frozenset[int]:
        """The trie's nodes behind an edge of these classes whose source is reached in ``nodes``; anchored plans start at the root."""
        dead = self.index.dead
        return frozenset(n for c in classes if c not in dead for n, parent in self.by_class.get(c, ()) if (root or not self.anchored if not parent else parent in nodes))

    def _path(self, path: Path) -> frozenset[int]:
        if not path:
            return frozenset()
        if path not in self._along:
            self._along[path] = self._next([self.index.automaton.resolve(path)], self._path(path[:-1]), len(path) == 1)
        return self._along[path]

    def counted(self, ends: list[tuple[int, int]]) -> dict[int, tuple[int, int]]:
        """For each key of (key, node): how many different nodes of the graph its nodes reach, and a checksum of them."""
        keys: dict[int, list[int]] = {}
        for key, node in ends:
            keys.setdefault(node, []).append(key)
        out: dict[int, tuple[int, int]] = {}
        for cell, n, total in self.cells.tallies():
            for key in {k for node in self.of(cell) for k in keys.get(node, ())}:
                a, b = out.get(key, (0, 0))
                out[key] = a + n, b + total
        return out


def _found(index: PathIndex, found: dict[int, tuple[int, int]]) -> DataFrame:
    return index.spark.createDataFrame([(k, n, c) for k, (n, c) in found.items()], "key int, n long, c long")


def batch(index: PathIndex, queries: list[tuple[int, Path]]) -> DataFrame:
    """(qid, nid) for many queries in as many joins as the longest plan has, not one job each."""
    trie = PlanTrie(index, queries)
    if not trie.ends:
        return index.spark.createDataFrame([], "qid long, nid long")
    return reduce(DataFrame.unionByName, reached(index, trie)).join(small(trie.ends, "qid long, node int", index.spark), "node").select("qid", "nid")


def batch_counts(index: PathIndex, queries: list[tuple[int, Path]]) -> DataFrame:
    """(qid, n_results, checksum) of many queries, those without results included; results are counted by plan, before queries are told apart."""
    trie = PlanTrie(index, queries)
    plans = dict(trie.ends)
    if isinstance(index, CellIndex):
        nodes = sorted(set(plans.values()))
        return counted(index.spark, [(q, plans.get(q, 0)) for q, _ in queries], _found(index, TrieCells(index, trie).counted([(n, n) for n in nodes])))
    found = [tally(x, "node") for x in reached(index, trie)]
    return counted(index.spark, [(q, plans.get(q, 0)) for q, _ in queries], reduce(DataFrame.unionByName, found).withColumnRenamed("node", "key") if found else None)


def descendant_counts(index: PathIndex, queries: list[tuple[int, str, str]], most: int = 200) -> DataFrame:
    """(qid, n_results, checksum) of many queries ``//a//b``.

    Different questions are answered once: those with finite and few label paths as one batch of chains, whose shared
    starts are evaluated once; the others (a cycle in what the summary leaves) one by one, by walking.
    """
    asked, of = keys_of(queries)
    chains, walks = [], []
    for (a, b), key in asked.items():
        paths = planner.rewrite(index, a, b, most)
        if paths is None:
            walks.append(descendant(index, a, b, "reach").select(F.lit(key).alias("key"), "nid"))
        else:
            chains += [(key, p) for p in paths]
    if isinstance(index, CellIndex) and not walks:
        trie = PlanTrie(index, chains)
        return counted(index.spark, of, _found(index, TrieCells(index, trie).counted(trie.ends)))
    nodes = reduce(DataFrame.unionByName, [batch(index, chains).select(F.col("qid").cast("int").alias("key"), "nid"), *walks])
    return counted(index.spark, of, tally(nodes.distinct(), "key"))


def value_counts(index: PathIndex, values: DataFrame, queries: list[tuple[int, Path, str]]) -> DataFrame:
    """(qid, n_results, checksum) of many queries for a path and a text; only nodes that hold one of the texts are kept of the paths' ends."""
    asked, of = keys_of(queries)
    trie = PlanTrie(index, [(k, p) for (p, _), k in asked.items()])
    plans = dict(trie.ends)
    wanted = small([(k, plans[k], v) for (_, v), k in asked.items() if k in plans], "key int, node int, value string", index.spark)
    if not trie.ends:
        return counted(index.spark, of, None)
    if isinstance(index, CellIndex):
        met = TrieCells(index, trie)
        last = {p[-1] for p, _ in asked}
        at = met.cells.behind(last)
        texts = small(sorted({(v,) for (_, v) in asked}), "value string", index.spark)
        ends = met.cells.edges(last, {c: [c] for c in at if met.of(c)}, value=True).join(texts, "value", "left_semi")
        told = ends.groupBy("of", "value").agg(F.count(F.lit(1)).alias("n"), F.sum(F.pmod("dst", F.lit(1_000_003))).alias("c"))
        nodes = small([(c, n) for c in at for n in sorted(met.of(c))], "of int, node int", index.spark)
        found = collected(told.join(nodes, "of").join(wanted, ["node", "value"]).groupBy("key").agg(F.sum("n").alias("n"), F.sum("c").alias("c")))
        return counted(index.spark, of, _found(index, {r.key: (r.n, r.c) for r in found}))
    held = cut(values.join(wanted, "value").select("key", "node", "nid").distinct())
    ends = reduce(DataFrame.unionByName, reached(index, trie))
    return counted(index.spark, of, tally(held.join(ends, ["node", "nid"], "left_semi").select("key", "nid"), "key"))


def descendant(index: PathIndex, a: str, b: str, mode: str = "auto") -> DataFrame:
    """End nodes of ``//a//b`` through children only.

    ``rewrite`` lists the label paths on the summary and answers them as chains; ``reach`` walks the extents
    that the summary leaves, until nothing new comes; ``auto`` rewrites where the paths are finite and few.
    """
    paths = planner.rewrite(index, a, b, 50 if mode == "auto" else 10_000) if mode in ("auto", "rewrite") else None
    if paths is None and mode == "rewrite":
        raise ValueError(f"//{a}//{b} has endless label paths on the summary: use mode='reach'")
    empty = index.spark.createDataFrame([], "nid long")
    if paths is not None:
        return reduce(DataFrame.union, [chain(index, p) for p in paths]).distinct() if paths else empty
    names = index.automaton.paths
    start, kept = planner.below(index, a, b)
    if not start:
        return empty
    inner = sorted({t for x in kept.values() for t in x})
    walk = _extent(index, inner).select("src", "dst", "last_label").distinct()
    attr = _extent(index, [i for i, p in enumerate(names) if p and p[-1].startswith("@")]).select(F.col("dst").alias("src")) if any(p and p[-1].startswith("@") for p in names) else None
    # Rows out of an attribute's node are references.
    walk = cut(walk.join(attr.distinct(), "src", "left_anti") if attr is not None else walk)
    front = _extent(index, start).select(F.col("dst").alias("src")).distinct()
    seen, hits = None, []
    while True:
        met = walk.join(front, "src", "left_semi").select("dst", "last_label").distinct()
        met = cut(met)
        hits.append(met.where(F.col("last_label") == b).select(F.col("dst").alias("nid")))
        new = met.select(F.col("dst").alias("src")).distinct()
        new = cut(new.join(seen, "src", "left_anti") if seen is not None else new)
        if new.isEmpty():
            return reduce(DataFrame.union, hits).distinct()
        seen = new if seen is None else seen.union(new)
        front = new


def by_value(index: PathIndex, values: DataFrame, path: Path, value: str, anchored: bool = False) -> DataFrame:
    """End nodes of a path whose text is ``value``; the value filter is pushed to the scan of the data table."""
    held = values.where(F.col("value") == value).select("nid").distinct()
    return chain(index, path, anchored).join(held, "nid", "left_semi")


def evaluate(index: PathIndex, query: PathQuery, values: DataFrame | None = None) -> DataFrame:
    if query.descendant:
        return descendant(index, *query.steps)
    if query.value is not None:
        if values is None:
            raise ValueError("a query with a value needs the data table")
        return by_value(index, values, query.steps, query.value, query.anchored)
    return chain(index, query.steps, query.anchored)


def in_document_order(nodes: DataFrame, limit: int | None = None) -> DataFrame:
    """Nodes in the order of their keys (kind, row key, slot), which follows the documents; ``limit`` keeps a page."""
    ordered = nodes.withColumn("pos_kind", F.pmod("nid", F.lit(16))).withColumn("pos_key", F.shiftrightunsigned("nid", 4)).orderBy("pos_kind", "pos_key").drop("pos_kind", "pos_key")
    return ordered if limit is None else ordered.limit(limit)


def page(index: PathIndex, path: Path, limit: int) -> DataFrame:
    """The first ``limit`` end nodes of a path in document order."""
    return in_document_order(chain(index, path, first=limit), limit)
