"""Comparators: determinized root-path summary, bisimulation summary, path-value trie, plain traversal."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lpindex.functions.paths import Path
from lpindex.operators.cells import Blocks, Unreached, on_paths, path_cells
from lpindex.plans.answers import counted, keys_of, tally
from lpindex.sources.families import TREES
from lpindex.sources.graph import ROOT, Graph
from lpindex.storage import TooMany, cut, small


#: Edges of a summary that the driver takes at once.
MOST_EDGES = 2_000_000


class SummaryTooLarge(RuntimeError):
    """A determinized summary has more states than allowed; it can grow exponentially with the data."""


@dataclass
class Summary:
    """A summary graph with extents: ``members(state_id, nid)``, edges on the driver."""

    members: DataFrame
    edges: list[tuple[int, str, int]]
    states: int
    lookups: int = field(default=0)

    def ends(self, path: Path, anchored: bool = False) -> set[int]:
        """States where the path can end: a walk over the whole summary, every edge looked up."""
        go: dict[int, list[tuple[str, int]]] = {}
        for a, x, b in self.edges:
            go.setdefault(a, []).append((x, b))
        at = {0} if anchored else set(range(self.states))
        for label in path:
            self.lookups += sum(len(go.get(s, ())) for s in at)
            at = {b for s in at for x, b in go.get(s, ()) if x == label}
        return at

    def chain(self, path: Path, anchored: bool = False) -> DataFrame:
        return self.members.where(F.col("state_id").isin(sorted(self.ends(path, anchored)))).select("nid").distinct()

    def descendant_ends(self, a: str, b: str) -> set[int]:
        """States that some label path from the root reaches by a, then children, then b: a walk over the whole summary.

        A state with "a was passed" as a second half: so each state is visited twice at most, whatever the cycles.
        """
        go: dict[int, list[tuple[str, int]]] = {}
        for s, x, t in self.edges:
            go.setdefault(s, []).append((x, t))
        found, seen, todo = set(), {(0, False)}, [(0, False)]
        while todo:
            s, below = todo.pop()
            for x, t in go.get(s, ()):
                self.lookups += 1
                # References leave from attributes; children never lead through these.
                onward = [(t, False)] if not below else []
                if x == a:
                    onward.append((t, True))
                if below and not x.startswith("@"):
                    onward.append((t, True))
                    if x == b:
                        found.add(t)
                for y in onward:
                    if y not in seen:
                        seen.add(y)
                        todo.append(y)
        return found

    def descendant(self, a: str, b: str) -> DataFrame:
        return self.members.where(F.col("state_id").isin(sorted(self.descendant_ends(a, b)))).select("nid").distinct()

    def by_value(self, values: DataFrame, path: Path, value: str, anchored: bool = False) -> DataFrame:
        return self.chain(path, anchored).join(values.where(F.col("value") == value).select("nid").distinct(), "nid", "left_semi")

    def _nodes(self, states: dict[int, set[int]]) -> DataFrame:
        """(key, nid) for the states of many questions, in one join with the members."""
        rows = [(k, x) for k, found in states.items() for x in sorted(found)]
        return self.members.join(small(rows, "key int, state_id int", self.members.sparkSession), "state_id").select("key", "nid").distinct()

    def chain_counts(self, queries: list[tuple[int, Path]]) -> DataFrame:
        """(qid, n_results, checksum) of many queries of family 1; every different path walks the summary."""
        asked, of = keys_of([(q, p) for q, p in queries])
        return counted(self.members.sparkSession, of, tally(self._nodes({k: self.ends(p) for (p,), k in asked.items()}), "key"))

    def descendant_counts(self, queries: list[tuple[int, str, str]]) -> DataFrame:
        asked, of = keys_of(queries)
        return counted(self.members.sparkSession, of, tally(self._nodes({k: self.descendant_ends(a, b) for (a, b), k in asked.items()}), "key"))

    def value_counts(self, values: DataFrame, queries: list[tuple[int, Path, str]]) -> DataFrame:
        asked, of = keys_of(queries)
        spark = self.members.sparkSession
        held = values.join(small([(k, v) for (_, v), k in asked.items()], "key int, value string", spark), "value").select("key", "nid").distinct()
        ends = self._nodes({k: self.ends(p) for (p, _), k in asked.items()})
        return counted(spark, of, tally(ends.join(held, ["key", "nid"], "left_semi"), "key"))


def _signature(frame: DataFrame, keys: list[str], of: str) -> DataFrame:
    """Order-free signatures of sets: their size and two sums of hashes, in decimal so that nothing overflows."""
    total = lambda seed: F.sum(F.xxhash64(F.lit(seed), of).cast("decimal(38,0)"))
    return frame.groupBy(*keys).agg(F.count(F.lit(1)).alias("size"), total(1).alias("s1"), total(2).alias("s2"))


_SIG = ["size", "s1", "s2"]


class LateSummary(Summary):
    """A summary whose members are made when they are first asked for; its size takes none."""

    def __init__(self, made: Callable[[], DataFrame], edges: list[tuple[int, str, int]], states: int) -> None:
        self._made, self.edges, self.states, self.lookups = made, edges, states, 0

    @cached_property
    def members(self) -> DataFrame:
        return self._made()


def _with_root(graph: Graph, told: DataFrame) -> DataFrame:
    """Members of the root's state and of those that cells tell (of, nid)."""
    return graph.spark.createDataFrame([(0, ROOT)], "state_id int, nid long").unionByName(told.select(F.col("of").alias("state_id"), "nid"))


def tree_summary(graph: Graph) -> Summary:
    """A tree of rules: a state for each label path from the root, which is both the determinized summary and the bisimulation."""
    cells = path_cells(graph)
    paths = sorted({(), *(p for c in cells.counts if c.target is not None for p in cells.payloads[c.target])}, key=lambda p: (len(p), p))
    number = {p: i for i, p in enumerate(paths)}

    def members() -> DataFrame:
        return _with_root(graph, cells.nodes({c: [number[p] for p in found if p in number] for c, found in enumerate(cells.payloads) if c != cells.root}))

    return LateSummary(members, sorted((number[p[:-1]], p[-1], i) for p, i in number.items() if p), len(paths))


class BlockSummary(LateSummary):
    """A bisimulation whose nodes are told by cells; its members are rows of the tables, not stored."""

    def __init__(self, graph: Graph, blocks: Blocks) -> None:
        self.graph, self.blocks = graph, blocks
        number = {c: i for i, c in enumerate([blocks.root, *sorted(blocks.found - {blocks.root})])}
        self._of = lambda c: number.get(blocks.block(c))
        super().__init__(self._nodes_by_state, sorted((number[a], x, number[b]) for a, x, b in blocks.moves()), len(number))

    def _nodes_by_state(self) -> DataFrame:
        cells = range(len(self.blocks.payloads))
        return _with_root(self.graph, self.blocks.nodes({c: [n] for c in cells if (n := self._of(c)) is not None and c != self.blocks.root}))

    def chain(self, path: Path, anchored: bool = False) -> DataFrame:
        if not path:
            return super().chain(path, anchored)
        ends = self.ends(path, anchored)
        return self.blocks.nodes({c: [0] for c in self.blocks.behind({path[-1]}) if self._of(c) in ends}, {path[-1]}).select("nid")


def determinize(graph: Graph, cap: int = 20_000) -> Summary:
    """Strong root-path summary: a state for each distinct set of nodes that some label path from the root reaches."""
    if graph.name in TREES and on_paths(graph):
        found = tree_summary(graph)
        if found.states > cap:
            raise SummaryTooLarge(f"more than {cap} states")
        return found
    spark = graph.spark
    edges = cut(graph.edges.select("src", "label", "dst").distinct())
    root = spark.createDataFrame([(0, ROOT)], "state_id int, nid long")
    members, fresh, known, out, n = root, root, cut(_signature(root, ["state_id"], "nid")), [], 1
    parts = [root]
    while True:
        reached = cut(fresh.join(edges, fresh.nid == edges.src).select("state_id", "label", "dst").distinct())
        signed = cut(_signature(reached, ["state_id", "label"], "dst"))
        old = known.select(F.col("state_id").alias("to"), *_SIG)
        new_rows = signed.select(*_SIG).distinct().join(old, _SIG, "left_anti").limit(cap + 1).collect()  # sizes and sums of new states only
        if n + len(new_rows) > cap:
            raise SummaryTooLarge(f"more than {cap} states")
        numbered = spark.createDataFrame([(n + i, r["size"], r["s1"], r["s2"]) for i, r in enumerate(sorted(new_rows))], "state_id int, size long, s1 decimal(38,0), s2 decimal(38,0)")
        n += len(new_rows)
        known = cut(known.unionByName(numbered.select(*known.columns)))
        target = cut(signed.join(known.select(F.col("state_id").alias("to"), *_SIG), _SIG).select("state_id", "label", "to"))
        rows = target.limit(MOST_EDGES + 1).collect()
        if len(rows) > MOST_EDGES:
            raise SummaryTooLarge(f"more than {MOST_EDGES} edges of new states")
        out += [(r["state_id"], r["label"], r["to"]) for r in rows]
        if not new_rows:
            break
        first = target.join(F.broadcast(numbered.select(F.col("state_id").alias("to"))), "to", "left_semi").groupBy("to").agg(F.min(F.struct("state_id", "label")).alias("f")).select("to", "f.state_id", "f.label")
        fresh = cut(reached.join(F.broadcast(first), ["state_id", "label"]).select(F.col("to").alias("state_id"), F.col("dst").alias("nid")))
        parts.append(fresh)
    members = parts[0]
    for p in parts[1:]:
        members = members.unionByName(p)
    return Summary(cut(members), sorted(set(out)), n)


def bisimulation(graph: Graph, rounds: int | None = None) -> Summary:
    """Backward bisimulation: nodes with the same incoming labels from the same blocks share a block.

    Refines until the blocks are stable; if ``rounds`` are given and don't suffice, that is an error.
    """
    if rounds is None and graph.name in TREES and on_paths(graph):
        return tree_summary(graph)
    if rounds is None and graph.by_rules:
        try:
            return BlockSummary(graph, Blocks(graph.stars))
        except (TooMany, Unreached):
            pass  # blocks of single nodes, or nodes beside the root's: both take the edges
    edges = cut(graph.edges.select("src", "label", "dst").distinct())
    nodes = graph.nodes()
    at = cut(nodes.select("nid", F.when(F.col("nid") == ROOT, 0).otherwise(1).cast("long").alias("block")))
    count = at.select("block").distinct().count()
    done = 0
    while True:
        if rounds is not None and done >= rounds:
            raise SummaryTooLarge(f"blocks aren't stable after {rounds} rounds")
        done += 1
        into = edges.join(at.select(F.col("nid").alias("src"), "block"), "src").select("dst", "label", "block").distinct().withColumn("pair", F.struct("label", "block"))
        signed = _signature(into, ["dst"], "pair")
        new = at.join(signed.withColumnRenamed("dst", "nid"), "nid", "left").select("nid", F.xxhash64("block", *_SIG).alias("block"))
        at = cut(new)
        found = at.select("block").distinct().count()
        if found == count:
            break
        count = found
    ids = cut(at.groupBy("block").agg(F.min("nid").alias("head")))
    # The root is alone in its block, and has the smallest id.
    rows = ids.orderBy("head").limit(1_000_001).collect()
    if len(rows) > 1_000_000:
        raise SummaryTooLarge("more than 1,000,000 blocks")
    names = graph.spark.createDataFrame([(r["block"], i) for i, r in enumerate(rows)], "block long, state_id int")
    members = cut(at.join(names, "block").select("state_id", "nid"))
    src, dst = members.select(F.col("state_id").alias("a"), F.col("nid").alias("src")), members.select(F.col("state_id").alias("b"), F.col("nid").alias("dst"))
    pairs = edges.join(src, "src").join(dst, "dst").select("a", "label", "b").distinct()
    found = pairs.limit(MOST_EDGES + 1).collect()
    if len(found) > MOST_EDGES:
        raise SummaryTooLarge(f"more than {MOST_EDGES} edges")
    return Summary(members, sorted(tuple(r) for r in found), len(rows))


def traverse(graph: Graph, path: Path, anchored: bool = False) -> DataFrame:
    """No index: the edges are scanned once for each step."""
    last = graph.edges.where(F.col("label") == path[0])
    if anchored:
        last = last.where(F.col("src") == ROOT)
    for label in path[1:]:
        last = graph.edges.where(F.col("label") == label).join(last.select(F.col("dst").alias("src")).distinct(), "src", "left_semi")
    return last.select(F.col("dst").alias("nid")).distinct()


def traverse_descendant(graph: Graph, a: str, b: str) -> DataFrame:
    """No index: walks down from every a until nothing new is met."""
    walk = cut(graph.edges.where(F.col("kind") == "child").select("src", "label", "dst"))
    front = graph.edges.where(F.col("label") == a).select(F.col("dst").alias("src")).distinct()
    seen, hits = front.limit(0), front.limit(0).select(F.col("src").alias("nid"))
    while True:
        met = cut(walk.join(front, "src", "left_semi"))
        hits = hits.union(met.where(F.col("label") == b).select("dst"))
        front = cut(met.select(F.col("dst").alias("src")).distinct().join(seen, "src", "left_anti"))
        if front.isEmpty():
            return hits.distinct()
        seen = seen.union(front)


def root_paths(graph: Graph, depth: int | None = None) -> DataFrame:
    """(nid, path) along containment edges only, level by level until none is left; with ``depth``, deeper nodes are an error."""
    walk = cut(graph.edges.where(F.col("kind") != "ref").select("src", "label", "dst"))
    at = walk.where(F.col("src") == ROOT).select(F.col("dst").alias("nid"), F.col("label").alias("path"))
    parts, left = [cut(at)], walk.count()
    while n := parts[-1].count():
        left -= n
        if left < 0:
            raise ValueError("containment edges make a cycle, or a node has two parents")
        if depth is not None and len(parts) > depth:
            raise ValueError(f"nodes deeper than {depth} labels")
        parts.append(cut(walk.join(parts[-1].select(F.col("nid").alias("src"), "path"), "src").select(F.col("dst").alias("nid"), F.concat_ws(".", "path", "label").alias("path"))))
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def skeleton(keys: list[str]) -> list[list[int]]:
    """For each of some sorted keys, the places that a Patricia trie of them tests on the way to it: where it parts from others."""
    shared = []
    for x, y in zip(keys, keys[1:], strict=False):
        n = next((i for i, (p, q) in enumerate(zip(x, y, strict=False)) if p != q), min(len(x), len(y)))
        shared.append(n)

    def sweep(lengths) -> list[list[int]]:
        """Going on from each key, the least shared length so far: all its different values are branches."""
        out, open_ = [[]], []
        for n in lengths:
            while open_ and open_[-1] > n:
                open_.pop()
            if not open_ or open_[-1] < n:
                open_.append(n)
            out.append(list(open_))
        return out

    left, right = sweep(shared), sweep(reversed(shared))[::-1]
    return [sorted(set(a) | set(b)) for a, b in zip(left, right, strict=True)]


class PathValueTrie:
    """Values keyed by their encoded root path: a sorted key table in blocks of ``block_bytes``.

    Each block has the skeleton of a Patricia trie: of a key it tests only the places where it parts from others.  A search by
    the end of a path compares those places alone, so it may return false candidates, and each is verified by its whole key.
    """

    def __init__(self, graph: Graph, block_bytes: int = 8192) -> None:
        labels = graph.labels()
        self.code = {x: chr(0x100 + i) for i, x in enumerate(labels)}
        spark = graph.spark
        table = spark.createDataFrame(list(self.code.items()), "label string, mark string")
        paths = root_paths(graph)
        distinct = paths.select("path").distinct()
        marks = distinct.select("path", F.posexplode(F.split("path", r"\.")).alias("i", "label")).join(F.broadcast(table), "label").groupBy("path").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("i", "mark"))), lambda x: x["mark"]), "").alias("marks"))
        key = F.concat("marks", F.lit("\x01"), "value")
        rows = cut(graph.values.where("value is not null").join(paths, "nid").join(marks, "path").select(key.alias("key"), "marks", "value", "nid", F.octet_length(key).alias("bytes")))
        self.bytes = rows.agg(F.coalesce(F.sum("bytes"), F.lit(0)).alias("b")).first()["b"]
        self.blocks = -(-self.bytes // block_bytes)

        def in_blocks(batches):
            import pyarrow as pa

            held, size = [], 0

            def block():
                found = skeleton([r["key"] for r in held])
                return pa.RecordBatch.from_pylist([{**r, "tested": t} for r, t in zip(held, found, strict=True)], schema=pa.schema([("key", pa.string()), ("marks", pa.string()), ("value", pa.string()), ("nid", pa.int64()), ("bytes", pa.int32()), ("tested", pa.list_(pa.int32()))]))

            for batch in batches:
                for row in batch.to_pylist():
                    if held and size + row["bytes"] > block_bytes:
                        yield block()
                        held, size = [], 0
                    held.append(row)
                    size += row["bytes"]
            if held:
                yield block()

        ordered = rows.repartitionByRange("key", "nid").sortWithinPartitions("key", "nid")
        self.keys = cut(ordered.mapInArrow(in_blocks, "key string, marks string, value string, nid long, bytes int, tested array<int>"))

    def _encode(self, path: Path) -> str | None:
        return "".join(self.code[x] for x in path) if all(x in self.code for x in path) else None

    def seek(self, path: Path, value: str) -> DataFrame:
        """The whole root path is known: one place in the sorted keys, found by file statistics."""
        marks = self._encode(path)
        return self.keys.where(F.lit(False) if marks is None else F.col("key") == marks + "\x01" + value).select("nid")

    def candidates(self, path: Path, value: str) -> DataFrame:
        """Only the path's end is known: all blocks are read, and keys compared at the places that their skeletons test."""
        marks = self._encode(path)
        if marks is None:
            return self.keys.limit(0)
        tail = F.lit(marks + "\x01" + value)
        off = F.length("key") - F.length(tail)
        agrees = F.forall("tested", lambda p: (p < off) | (p >= F.length("key")) | (F.substring("key", p + 1, F.lit(1)) == F.substring(tail, p - off + 1, F.lit(1))))
        return self.keys.where((off >= 0) & agrees)

    def scan(self, path: Path, value: str) -> DataFrame:
        """Candidates, each verified by its whole key."""
        return self.candidates(path, value).where(F.col("marks").endswith(self._encode(path) or "\x00") & (F.col("value") == value)).select("nid").distinct()

    def cost(self, path: Path, value: str) -> dict[str, int]:
        """Candidates, those that are false, and blocks read by a search for the end of a path."""
        made = self.candidates(path, value).select(F.col("marks").endswith(self._encode(path) or "\x00").alias("p"), (F.col("value") == value).alias("v"))
        n, hits = made.agg(F.count(F.lit(1)), F.coalesce(F.sum((F.col("p") & F.col("v")).cast("int")), F.lit(0))).first()
        return {"candidates": n, "hits": hits, "false": n - hits, "blocks": self.blocks}
