"""Families of edge rules as they stand: all edges that a table's row gives, without the edges as a table of their own.

A node's type is the slot and the kind in its id.  A rule's source is made in the same row if the only rule into its type
makes it there, so that what is known of the row's source holds for it; other sources are *hubs*, looked up by node.
That takes keys without repeats and targets whose ids don't collide: ``sound`` tells.
"""

from __future__ import annotations

import re
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lpindex.sources.families import Rule
from lpindex.storage import all_collected, cut

ROOT_EXPR = "CAST(0 AS BIGINT)"
_NID = re.compile(r"^\(\(CAST\((.*) AS BIGINT\) \* 32\) \+ (\d+)\) \* 16 \+ (\d+)$")
_LITERAL = re.compile(r"^'([^']*)'$")
#: The first key of the partitions that a subquery numbers rows in.
_WITHIN = re.compile(r"row_number\(\) OVER \(PARTITION BY (\w+)")
#: What the numbers of such rows are added to.
_BASE = re.compile(r"SELECT \*, (.*) \+ row_number\(\) OVER")
MOST_LABELS = 100_000


def node_type(nid: str) -> tuple[int, int] | None:
    """(slot, kind) of a node id's expression; None for the root."""
    return None if nid == ROOT_EXPR else (int((m := _NID.match(nid))[2]), int(m[3]))


#: The key in a node's id.
KEY_OF = "shiftright(nid, 9)"


def node_key(nid: str) -> str:
    """The key that an id's expression is made of."""
    return f"CAST({_NID.match(nid)[1]} AS BIGINT)"


class Stars:
    """``scan`` reads a rule's table or subquery; with a column, its rows are dealt out by that column first."""

    def __init__(self, spark: SparkSession, scan, rules: list[Rule]) -> None:
        self.spark, self._scan, self.rules, self._scans, self._numbered = spark, scan, rules, {}, {}
        self.tables = list(dict.fromkeys(r.table for r in rules))
        self.into: dict[tuple, list[Rule]] = {}
        for r in rules:
            self.into.setdefault(node_type(r.dst), []).append(r)
        #: Keys of a type's own table, where ``sound`` counted them.
        self.sizes: dict[tuple, int] = {}
        made = {r: self.maker(r) for r in rules}
        #: Types whose nodes are looked up: several rules make them, or rows of another table leave from them.
        self.hubs = [t for t, rs in self.into.items() if len(rs) > 1 or any(node_type(r.src) == t and made[r] is None for r in rules)]
        #: Hubs that other hubs' rules start from.
        self.feeding = [t for t in self.hubs if any(t in self.needs(h) for h in self.hubs)]

    def maker(self, rule: Rule) -> Rule | None:
        """The rule that makes a rule's source in the same row."""
        t = node_type(rule.src)
        if t is None or len(self.into.get(t, ())) != 1:
            return None
        only = self.into[t][0]
        return only if only.table == rule.table and only.dst == rule.src and only.where in ("true", rule.where) else None

    def start(self, rule: Rule) -> tuple[int, int] | None:
        """The type of the hub (or None: the root) that a rule's source is known from."""
        while (only := self.maker(rule)) is not None:
            rule = only
        return node_type(rule.src)

    def needs(self, hub) -> set:
        return {t for r in self.into[hub] if (t := self.start(r)) is not None}

    def scan(self, table: str) -> DataFrame:
        if table not in self._scans:
            self._scans[table] = self._scan(table)
        return self._scans[table]

    def numbered(self, table: str, rules: list[Rule], kept: bool = False, where: str = "true") -> DataFrame:
        """The same where rows that a subquery numbers are dealt out by the first key that it numbers within: looking up that key's node takes no second shuffle.

        ``kept``: for several readers, rows are numbered once and kept, with the columns that ids, labels, conditions and texts of these take.
        ``where``: only these rows are asked for.
        """
        for x in dict.fromkeys([where, "true"]):
            if (table, x) in self._numbered and self._columns(table, rules) <= set(self._numbered[table, x].columns):
                return self._numbered[table, x].where(where)
        if (key := _WITHIN.search(table)) is None or not any(re.search(r"\brk\b", r.src + r.dst) for r in rules):
            return self.scan(table).where(where)
        rows = self._scan(table, key[1]).where(where)
        if kept:
            self._numbered[table, where] = rows = cut(rows.select(*[c for c in rows.columns if c in self._columns(table, rules) | self._columns(table)]))
        return rows

    @staticmethod
    def before_numbers(table: str, nid: str) -> str | None:
        """The lowest id that a row can get, told without its number; None where rows of this table aren't numbered for it."""
        base = _BASE.search(table)
        return re.sub(r"\brk\b", f"({base[1]})", nid) if base and re.search(r"\brk\b", nid) else None

    def _columns(self, table: str, rules: list[Rule] | None = None) -> set[str]:
        """Columns that some rules take, or those that ids, labels and conditions of all rules of a table take."""
        parts = [(r.src, r.dst, r.where, r.label, self.present(r.dst), *([r.value] if r.value and rules is not None else [])) for r in (rules if rules is not None else [r for r in self.rules if r.table == table])]
        return set(re.findall(r"\b[a-z_]+\b", " ".join(x for p in parts for x in p))) & set(self.scan(table).columns)

    @staticmethod
    def present(nid: str) -> str:
        """Whether a node id isn't null, without numbering rows for it."""
        key = _NID.match(nid)[1]
        return "l_orderkey IS NOT NULL AND l_linenumber IS NOT NULL" if key == "rk" else f"{key} IS NOT NULL"

    @cached_property
    def labels(self) -> dict[Rule, list[str]]:
        """The labels that each rule's edges have; one scan a table."""
        out, asked = {}, [[r for r in self.rules if r.table == table] for table in self.tables]
        frames = []
        for table, rules in zip(self.tables, asked, strict=True):
            parts = [F.max(F.expr(f"CASE WHEN {r.where} THEN 1 END")) if _LITERAL.match(r.label) else F.collect_set(F.expr(f"CASE WHEN {r.where} THEN {r.label} END")) for r in rules]
            frames.append(self.scan(table).agg(*[p.alias(f"c{i}") for i, p in enumerate(parts)]))
        for rules, found in zip(asked, all_collected(frames), strict=True):
            for r, x in zip(rules, found[0], strict=True):
                out[r] = ([_LITERAL.match(r.label)[1]] if x else []) if _LITERAL.match(r.label) else sorted(x)
                if len(out[r]) > MOST_LABELS:
                    raise ValueError("more than 100,000 labels")
        return out

    @cached_property
    def sound(self) -> bool:
        """No key repeats, and numbered rows fit the numbers of their ids."""
        frames, made = [], []
        for table in self.tables:
            keys = {_NID.match(r.dst)[1]: t for t, rs in self.into.items() for r in rs if r.table == table and t[0] == 0 and r.kind == "child"}
            rows = self.scan(table)
            if "rk" in keys:
                frames.append(rows.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n"), F.min("l_linenumber").alias("a"), F.max("l_linenumber").alias("b")).agg(F.coalesce(F.max("n") <= 64, F.lit(True)), F.expr("coalesce(min(a) >= 0 AND max(b) < 8, true)")))
                made.append(None)
            for key in keys.keys() - {"rk"}:
                frames.append(rows.agg(F.count(F.expr(key)), F.count_distinct(F.expr(key))))
                made.append(keys[key])
        fine = True
        for t, ((a, b),) in zip(made, all_collected(frames), strict=True):
            if t is not None:
                self.sizes[t] = b
            fine = fine and (a and b if t is None else a == b)
        return fine
