"""States of nodes on a family of rules: nodes that agree share a *cell*, so that only cells are carried along, never sets or paths.

A cell stands for a payload on the driver (label paths, classes, plan nodes, blocks).  ``step`` tells the payload behind an
edge from its source's and its label, ``merge`` that of a node from its incoming edges'.  Cells of hubs are tables in the shared
folder; those of all other nodes follow in the row that makes them.  Counts by cell are small, and answers are sums over cells.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Hashable
from dataclasses import dataclass
from functools import cached_property, reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lpindex.sources.families import Rule
from lpindex.sources.stars import _LITERAL, KEY_OF, Stars, node_key, node_type
from lpindex.storage import MOST_BROADCAST, TooMany, all_collected, collected, cut

MOST_CELLS = 100_000
#: A hub of so many keys is told on the driver.
FEW = 10_000
#: Sums that answers take, by name: SQL of an edge's source and target.
SUMS = {"s_edge": ("{src} % 1000003 * 7 + {dst} % 1000003"), "s_node": "pmod({dst}, 1000003)"}


@dataclass(frozen=True)
class Count:
    """Edges of a rule by label, source's cell (None: the root doesn't reach it) and own cell; ``sums`` are those of ``SUMS``."""

    rule: Rule
    label: str
    source: int | None
    target: int | None
    n: int
    sums: tuple[int, ...] = ()


class Cells:
    def __init__(self, stars: Stars, root: Hashable, step: Callable, merge: Callable, size: Callable = len) -> None:
        """Payloads only grow, and ``size`` with them: rounds end when no hub's total grows any more."""
        self.stars, self.step, self.merge = stars, step, merge
        self.payloads: list[Hashable] = []
        self.ids: dict[Hashable, int] = {}
        self.root = self.cell(root)
        self.hubs: dict[tuple, DataFrame] = {}
        self.sizes: dict[tuple, dict[int, int]] = {}
        #: By table and source: True, or the number of nodes with which some source was missing.
        self._within: dict[tuple[str, str], bool | int] = {}
        self._onward: dict[tuple[int, str], int] = {}
        self._grow(size)

    def cell(self, payload: Hashable) -> int:
        if payload not in self.ids:
            if len(self.payloads) >= MOST_CELLS:
                raise TooMany(f"more than {MOST_CELLS} different states of nodes")
            self.ids[payload] = len(self.payloads)
            self.payloads.append(payload)
        return self.ids[payload]

    def onward(self, cell: int, label: str) -> int:
        """The cell behind an edge; -1 where the edge isn't followed."""
        if (cell, label) not in self._onward:
            made = self.step(self, cell, label)
            self._onward[cell, label] = -1 if made is None else self.cell(made)
        return self._onward[cell, label]

    # --- rounds -------------------------------------------------------------------------------------------------------------

    def _known(self, rule: Rule) -> bool:
        t = self.stars.start(rule)
        return t is None or t in self.hubs

    def _hub(self, hub) -> DataFrame:
        """(nid, cell) of a hub's nodes, from those of the hubs before them."""
        stars = self.stars
        rules = [r for r in stars.into[hub] if self._known(r)]
        parts = []
        for table in dict.fromkeys(r.table for r in rules):
            own = [r for r in rules if r.table == table]
            rows, at = self.rows(table, own, ends=True)
            parts += [rows.select(F.expr(r.dst).alias("nid"), F.col(at[r][1]).alias("cell")).where("nid IS NOT NULL AND cell IS NOT NULL") for r in own]
        found = reduce(DataFrame.unionByName, parts)
        single = len(stars.into[hub]) == 1 and rules[0].kind == "child"
        if stars.sizes.get(hub, FEW + 1) <= FEW and len(few := collected(found if single else found.distinct())) <= MOST_BROADCAST:
            by: dict[int, list[int]] = {}
            for r in few:
                by.setdefault(r.nid, []).append(r.cell)
            own = {nid: self._united(sorted(cells)) for nid, cells in by.items()}
            self.sizes[hub] = dict(Counter(own.values()))
            return stars.spark.createDataFrame(sorted(own.items()), "nid long, cell int")
        if single:
            out = cut(found)
            counted = [(r.cell, self._united([r.cell]), r["count"]) for r in collected(out.groupBy("cell").count())]
            self.sizes[hub] = {}
            for _, c, n in counted:
                self.sizes[hub][c] = self.sizes[hub].get(c, 0) + n
            return self._renamed(out, {old: new for old, new, _ in counted})
        sets = cut(found.groupBy("nid").agg(F.sort_array(F.collect_set("cell")).alias("cells")))
        known = [(r.cells, self._united(r.cells), r["count"]) for r in collected(sets.groupBy("cells").count(), MOST_CELLS)]
        self.sizes[hub] = {}
        for _, c, n in known:
            self.sizes[hub][c] = self.sizes[hub].get(c, 0) + n
        if len({c for _, c, _ in known}) == 1:
            return sets.select("nid", F.lit(known[0][1]).alias("cell"))
        names = stars.spark.createDataFrame([x[:2] for x in known], "cells array<int>, cell int")
        return sets.join(F.broadcast(names), "cells").select("nid", "cell")

    def _united(self, cells: list[int]) -> int:
        return self.cell(reduce(self.merge, [self.payloads[c] for c in cells]))

    @staticmethod
    def _renamed(table: DataFrame, names: dict[int, int]) -> DataFrame:
        """A hub's table with other numbers of its cells."""
        if all(old == new for old, new in names.items()):
            return table
        return table.select("nid", F.get(_ints([names.get(c, -1) for c in range(max(names) + 1)]), F.col("cell")).alias("cell"))

    def _grow(self, size: Callable) -> None:
        stars, version, seen, weight = self.stars, {}, {}, {}
        todo = stars.feeding
        while True:
            moved = False
            for hub in todo:
                if not any(self._known(r) for r in stars.into[hub]):
                    continue
                behind = {t: version.get(t, 0) for t in stars.needs(hub)}
                if seen.get(hub) == behind:
                    continue
                seen[hub] = behind
                self.hubs[hub] = self._hub(hub)
                total = sum(n * size(self.payloads[c]) for c, n in self.sizes[hub].items())
                if weight.get(hub) != total:
                    weight[hub], version[hub], moved = total, version.get(hub, 0) + 1, True
            if not moved:
                break

    def hub(self, hub) -> DataFrame:
        """(nid, cell) of a hub; one that no other hub needs is made when it is first asked for."""
        if hub not in self.hubs:
            self.hubs[hub] = self._hub(hub)
        return self.hubs[hub]

    def size(self, hub) -> dict[int, int]:
        """A hub's nodes by cell."""
        self.hub(hub)
        return self.sizes[hub]

    # --- rows ---------------------------------------------------------------------------------------------------------------

    def _same(self, rules: list[Rule], t) -> bool:
        """Whether the edges of these rules, which all start from a hub, have the same cell whichever of its cells they start from."""
        found = set(self.size(t))
        for r in rules:
            behind = [{c: c for c in found}]
            for rule in self._line(r):
                behind = [{c: self.onward(own, x) for c, own in b.items() if own >= 0} for b in behind for x in self.stars.labels[rule]]
            if any(len(b) not in (0, len(found)) or len(set(b.values())) > 1 for b in behind):
                return False
        return bool(found)

    def _covered(self, table: str, src: str, t) -> bool:
        """Whether a hub has every source that a table's rows name; nodes once reached stay so."""
        n = sum(self.size(t).values())
        if self._within.get((table, src)) not in (True, n):
            named = self.stars.scan(table).select(F.expr(node_key(src)).alias("key")).where("key IS NOT NULL").distinct()
            missing = collected(named.join(self.hub(t).select(F.expr(KEY_OF).alias("key")), "key", "left_anti").limit(1))
            self._within[table, src] = n if missing else True
        return self._within[table, src] is True

    def rows(self, table: str, rules: list[Rule], numbered: bool = False, kept: bool = False, ends: bool = False, where: str = "true") -> tuple[DataFrame, dict[Rule, tuple[str, str]]]:
        """A table's rows with the cells of some rules' edges: columns of the source's and of the edge's own (null: no edge, or its source isn't reached).

        ``ends``: only the own cells of these rules are asked for, so a hub isn't looked up where its cell makes no difference.
        ``where``: only these rows are.
        """
        stars = self.stars
        every = list(dict.fromkeys(y for r in rules for y in self._line(r)))
        rows, looked, names, domain = (stars.numbered(table, rules, kept, where) if numbered else stars.scan(table).where(where)), {}, {}, {}
        for i, rule in enumerate(every):
            made, t = stars.maker(rule), node_type(rule.src)
            if t is None:
                source, known = F.lit(self.root), {self.root}
            elif made is not None:
                source, known = F.when(F.expr(stars.present(rule.src)), F.col(names[made][1])), domain[made]
            else:
                if rule.src not in looked:
                    looked[rule.src] = f"hub_{i}"
                    hub = self.hub(t).select(F.expr(KEY_OF).alias(f"key_{i}"), F.col("cell").alias(f"hub_{i}"))
                    small = sum(self.size(t).values()) <= MOST_BROADCAST
                    behind = [r for r in rules if self._line(r)[0].src == rule.src]
                    if ends and not small and self._same(behind, t) and self._covered(table, rule.src, t):
                        rows = rows.withColumn(f"hub_{i}", F.when(F.expr(stars.present(rule.src)), F.lit(min(self.size(t)))))
                    else:
                        hub = F.broadcast(hub) if small else hub.hint("shuffle_hash")
                        rows = rows.join(hub, F.expr(node_key(rule.src)) == F.col(f"key_{i}"), "left").drop(f"key_{i}")
                source, known = F.col(looked[rule.src]), set(self.size(t))
            rows = rows.withColumn(f"from_{i}", source)
            labels = stars.labels[rule]
            targets = {x: [self.onward(c, x) if c in known else -1 for c in range(max(known, default=0) + 1)] for x in labels}
            if _LITERAL.match(rule.label):
                own = F.get(_ints(targets[labels[0]]) if labels else F.array(F.lit(-1)), F.col(f"from_{i}"))
            else:
                by_label = stars.spark.createDataFrame(list(targets.items()), f"label_{i} string, targets_{i} array<int>")
                rows = rows.join(F.broadcast(by_label), F.expr(rule.label) == F.col(f"label_{i}"), "left")
                own = F.get(F.col(f"targets_{i}"), F.col(f"from_{i}"))
            rows = rows.withColumn(f"to_{i}", own).withColumn(f"to_{i}", F.when(F.expr(rule.where) & (F.col(f"to_{i}") >= 0), F.col(f"to_{i}")))
            names[rule] = (f"from_{i}", f"to_{i}")
            domain[rule] = {t for x in targets.values() for t in x if t >= 0}
        return rows, names

    def _line(self, rule: Rule) -> list[Rule]:
        """A rule behind those that make its source."""
        made = self.stars.maker(rule)
        return [*(self._line(made) if made is not None else []), rule]

    # --- counts -------------------------------------------------------------------------------------------------------------

    def _counted(self, sums: bool) -> list[Count]:
        out, asked, frames = [], [], []
        for table in self.stars.tables:
            rules = [r for r in self.stars.rules if r.table == table]
            rows, at = self.rows(table, rules, numbered=sums)
            keys = []
            for i, r in enumerate(rules):
                label = F.lit("") if _LITERAL.match(r.label) else F.expr(r.label)
                keys.append(F.when(F.expr(r.where), F.struct(label.alias("x"), F.col(at[r][0]).alias("f"), F.col(at[r][1]).alias("t"))).alias(f"key_{i}"))
            wide, totals = rows, []
            if sums:
                for i, r in enumerate(rules):
                    totals += [F.sum(F.expr(q.format(src=f"({r.src})", dst=f"({r.dst})"))).alias(f"{name}_{i}") for name, q in SUMS.items()]
            asked.append(rules)
            frames.append(wide.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), *totals))
        for rules, found in zip(asked, all_collected(frames), strict=True):
            for r in found:
                for i, rule in enumerate(rules):
                    if (k := r[f"key_{i}"]) is not None:
                        label = m[1] if (m := _LITERAL.match(rule.label)) else k.x
                        out.append(Count(rule, label, k.f, k.t, r.n, tuple(r[f"{name}_{i}"] or 0 for name in SUMS) if sums else ()))
        return out

    @cached_property
    def counts(self) -> list[Count]:
        return self.summed if "summed" in self.__dict__ else self._counted(False)

    @cached_property
    def summed(self) -> list[Count]:
        """The counts with sums over the ids, which take rows that are numbered."""
        return self._counted(True)

    def tallies(self) -> list[tuple[int, int, int]]:
        """(cell, nodes, sum of ``s_node``) of all nodes but the root."""
        hubs = self.stars.hubs
        out = [(c.target, c.n, c.sums[1]) for c in self.summed if c.target is not None and node_type(c.rule.dst) not in hubs]
        for table in map(self.hub, hubs):
            out += [tuple(r) for r in collected(table.groupBy("cell").agg(F.count(F.lit(1)).alias("n"), F.sum(F.expr(SUMS["s_node"].format(dst="nid"))).alias("s")))]
        return out

    def behind(self, labels) -> list[int]:
        """All cells that edges with these labels have."""
        wanted = set(labels)
        return sorted({t for r in self.stars.rules for x in wanted.intersection(self.stars.labels[r]) for c in self._sources(r) if (t := self.onward(c, x)) >= 0} | {c for t in self.stars.hubs if any(wanted.intersection(self.stars.labels[r]) for r in self.stars.into[t]) for c in self.size(t)})

    def edges(self, labels, targets: dict[int, list[int]], value: bool = False) -> DataFrame:
        """(label, of, src, dst): edges with these labels whose own cell has numbers in ``targets``, once for each; with ``value`` the target's text too."""
        labels, parts = set(labels), []
        for table in self.stars.tables:
            rules = [r for r in self.stars.rules if r.table == table and labels.intersection(self.stars.labels[r]) and (r.value or not value)]
            rules = [r for r in rules if any(targets.get(self.onward(c, x)) for c in self._sources(r) for x in self.stars.labels[r] if x in labels)]
            if rules:
                own = lambda r: [F.expr(r.label).alias("label"), F.expr(r.src).alias("src"), F.expr(r.dst).alias("dst"), *([F.expr(r.value).cast("string").alias("value")] if value else [])]
                parts.append(self._told(table, rules, targets, own, lambda r: F.expr(r.label).isin(sorted(labels)), kept=value))
        if not parts:
            return self.stars.spark.createDataFrame([], "of int, label string, src long, dst long" + (", value string" if value else ""))
        return reduce(DataFrame.unionByName, parts)

    def nodes(self, numbers: dict[int, list[int]], labels=None, first: int | None = None) -> DataFrame:
        """(of, nid): nodes (but the root) whose cell has numbers, once for each; ``labels``: only nodes that edges with these lead to have any.

        ``first``: the first so many in the order of documents are asked for; others may be among them.
        """
        stars, parts = self.stars, []
        leads = lambda r: labels is None or not set(labels).isdisjoint(stars.labels[r])
        for t in stars.hubs:
            if any(leads(r) for r in stars.into[t]) and any(numbers.get(c) for c in self.size(t)):
                parts.append(self.hub(t).select(F.explode(F.get(self._listed(numbers), F.col("cell"))).alias("of"), "nid"))
        for table in stars.tables:
            rules = [r for r in stars.rules if r.table == table and node_type(r.dst) not in stars.hubs and leads(r)]
            rules = [r for r in rules if any(numbers.get(self.onward(c, x)) for c in self._sources(r) for x in stars.labels[r])]
            if rules:
                parts.append(self._told(table, rules, numbers, lambda r: [F.expr(r.dst).alias("nid")], first=first))
        return reduce(DataFrame.unionByName, parts) if parts else stars.spark.createDataFrame([], "of int, nid long")

    def _listed(self, numbers: dict[int, list[int]]):
        return _arrays([numbers.get(i, []) for i in range(len(self.payloads))])

    def _told(self, table: str, rules: list[Rule], numbers: dict[int, list[int]], own: Callable, where: Callable | None = None, kept: bool = False, first: int | None = None) -> DataFrame:
        """A row for each number of the own cells of some rules' edges, with columns of the edge: one pass over the table for all rules."""
        any_of = lambda parts: "true" if "true" in parts else " OR ".join(f"({x})" for x in dict.fromkeys(parts))
        some = any_of([r.where for r in rules])
        if first is not None and (early := any_of([self._early(r, numbers, first) for r in rules])) != "true":
            some = early if some == "true" else f"({some}) AND ({early})"
        rows, at = self.rows(table, rules, numbered=True, kept=kept, ends=True, where=some)
        listed, told = self._listed(numbers), []
        for r in rules:
            asked = F.col(at[r][1]).isNotNull() if where is None else F.col(at[r][1]).isNotNull() & where(r)
            told.append(F.when(asked, F.struct(F.get(listed, F.col(at[r][1])).alias("found"), *own(r))))
        rows = rows.select(told[0].alias("e")) if len(told) == 1 else rows.select(F.explode(F.array(*told)).alias("e"))
        rows = rows.where("e IS NOT NULL").select("e.*")
        return rows.select(F.explode("found").alias("of"), *[c for c in rows.columns if c != "found"])

    def _early(self, rule: Rule, numbers: dict[int, list[int]], first: int) -> str:
        """A condition that the rows of a rule's first nodes in the order of documents hold, so that no others have to be numbered."""
        low = self.stars.before_numbers(rule.table, rule.dst)
        if low is None:
            return "true"
        rows, at = self.rows(rule.table, [rule], ends=True, where=rule.where)
        key = f"shiftrightunsigned({low}, 4)"
        found = collected(rows.where(F.size(F.get(self._listed(numbers), F.col(at[rule][1]))) > 0).select(F.expr(key).alias("key")).where("key IS NOT NULL").orderBy("key").limit(first), first)
        return f"{key} <= {found[-1].key}" if len(found) == first else "true"

    def _sources(self, rule: Rule) -> set[int]:
        """The cells that a rule's sources can have."""
        made, t = self.stars.maker(rule), node_type(rule.src)
        if t is None:
            return {self.root}
        if made is None:
            return set(self.size(t))
        return {c for s in self._sources(made) for x in self.stars.labels[made] if (c := self.onward(s, x)) >= 0}


class Unreached(ValueError):
    """Some edge's source is no node that the root reaches."""


#: Payloads of blocks: the root, and all other nodes before the first round.
_TOP, _ANY = "root", "any"


class Blocks(Cells):
    """Cells that are blocks of the backward bisimulation: a payload is the set of (label, source's block one round before) of a node's incoming edges.

    Rounds go side by side for all hubs, from one block of all nodes but the root, until the number of blocks stays.  A hub
    whose sources were not split any further in a round has its blocks renamed on the driver, without reading its tables.
    """

    def __init__(self, stars: Stars) -> None:
        self.depth, self._shorter = 0, {}
        super().__init__(stars, _TOP, lambda own, c, x: frozenset([(x, c)]) if own.depth else _ANY, lambda a, b: a if a == b else a | b, lambda payload: 1)

    def _united(self, cells: list[int]) -> int:
        if not self.depth:
            return self.cell(_ANY)
        return self.cell(frozenset((x, self.cropped(s, self.depth - 1)) for c in cells for x, s in self.payloads[c]))

    def cropped(self, cell: int, depth: int) -> int:
        """The block after ``depth`` rounds of nodes that are in this one after more."""
        if cell == self.root:
            return cell
        if (cell, depth) not in self._shorter:
            p = self.payloads[cell]
            self._shorter[cell, depth] = self.cell(_ANY if not depth or p == _ANY else frozenset((x, self.cropped(s, depth - 1)) for x, s in p))
        return self._shorter[cell, depth]

    def _grow(self, size: Callable) -> None:
        super()._grow(size)
        leaving = [t for t in self.stars.hubs if any(self.stars.start(r) == t for r in self.stars.rules)]
        for t in leaving:
            self.hub(t)
        self._whole()
        count = 0
        while True:
            self.depth += 1
            self._onward.clear()
            made = {}
            for hub in leaving:
                before = self.sizes[hub]
                made[hub] = self._lifted(hub) or (self._hub(hub), self.sizes[hub])
                self.sizes[hub] = before
            for hub, (table, sizes) in made.items():
                self.hubs[hub], self.sizes[hub] = table, sizes
            found = len(self._blocks(leaving))
            if found == count:
                break
            count = found

    def _whole(self) -> None:
        """All sources are nodes that the root reaches, so that these are all nodes."""
        for table in self.stars.tables:
            own = [r for r in self.stars.rules if r.table == table and node_type(r.src) is not None and self.stars.maker(r) is None]
            if own:
                ((missing,),) = collected(self.stars.scan(table).agg(F.max(F.expr(" OR ".join(f"(({r.where}) AND NOT ({self.stars.present(r.src)}) AND {self.stars.present(r.dst)})" for r in own)))))
                if missing or not all(self._covered(table, src, node_type(src)) for src in dict.fromkeys(r.src for r in own)):
                    raise Unreached(f"nodes of {table} hang on missing ones")

    def _lifted(self, hub) -> tuple[DataFrame, dict[int, int]] | None:
        """A hub's nodes in this round, if the blocks of its sources were only renamed in the one before."""
        if self.depth == 1:
            return None
        now: dict[int, int] = {}
        for s in {s for r in self.stars.into[hub] for s in self._sources(r)}:
            new = self.cropped(s, self.depth - 1)
            if now.setdefault(self.cropped(s, self.depth - 2), new) != new:
                return None
        names = {c: self.cell(frozenset((x, now[s]) for x, s in self.payloads[c])) for c in self.sizes[hub]}
        return self._renamed(self.hubs[hub], names), {names[c]: n for c, n in self.sizes[hub].items()}

    def _blocks(self, leaving: list) -> set[int]:
        """Blocks of hubs that edges leave, and of the nodes that rules could hang on them."""
        hubs, out = self.stars.hubs, {c for t in leaving for c in self.sizes[t]}
        for r in self.stars.rules:
            if node_type(r.dst) not in hubs:
                out |= {self.block(self.onward(c, x)) for c in self._sources(r) for x in self.stars.labels[r]}
        return out

    def block(self, cell: int) -> int:
        return self.cropped(cell, self.depth)

    @cached_property
    def found(self) -> set[int]:
        """Blocks that have nodes, the root's first of all."""
        hubs, frames, out = self.stars.hubs, [], {self.root, *(c for t in self.stars.hubs for c in self.size(t))}
        for table in self.stars.tables:
            rules = [r for r in self.stars.rules if r.table == table and node_type(r.dst) not in hubs]
            if rules:
                rows, at = self.rows(table, rules, ends=True)
                frames.append(rows.agg(*[F.collect_set(at[r][1]).alias(f"c{i}") for i, r in enumerate(rules)]))
        return out | {self.block(c) for ((*sets,),) in all_collected(frames) for x in sets for c in x}

    def moves(self) -> list[tuple[int, str, int]]:
        """(block, label, block) of all edges, read off the payloads: blocks of the last two rounds are the same."""
        now = {self.cropped(c, self.depth - 1): c for c in self.found}
        return sorted((now[s], x, c) for c in self.found if c != self.root for x, s in self.payloads[c])


def _ints(numbers: list[int]):
    return F.expr(f"array({', '.join(map(str, numbers))})")


def _arrays(lists: list[list[int]]):
    """Lists by cell, as a literal."""
    return F.expr("array(" + ", ".join(f"array({', '.join(map(str, x))})" if x else "CAST(array() AS array<int>)" for x in lists) + ")")


def path_cells(graph) -> Cells:
    """Cells of the label paths from the root, for families without cycles; made once a graph."""
    if not hasattr(graph, "_path_cells"):
        graph._path_cells = Cells(
            graph.stars, frozenset([()]),
            lambda own, c, x: frozenset((*p, x) for p in own.payloads[c]),
            lambda a, b: a | b,
        )
    return graph._path_cells


def acyclic(stars: Stars) -> bool:
    """No hub can be reached from itself."""
    seen: dict = {}

    def ends(t) -> bool:
        if t not in seen:
            seen[t] = False
            seen[t] = all(ends(x) for x in stars.needs(t))
        return seen[t]

    return all(ends(t) for t in stars.hubs)


def on_paths(graph) -> bool:
    """Whether a graph's nodes can be told by their label paths from the root."""
    return graph.by_rules and acyclic(graph.stars)
