"""Label paths: parsing queries, and containment tests on arrays with built-in functions.

Grammar: steps of labels after ``/`` or ``//``; ``@ref=>tag`` is the two labels ``@ref`` and ``tag``; an
optional ``[text()='value']`` at the end.  A leading ``//`` matches anywhere, a leading ``/`` at the root;
``//a//b`` asks for b somewhere below a.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

Path = tuple[str, ...]


@dataclass(frozen=True)
class PathQuery:
    steps: Path
    anchored: bool = False
    descendant: bool = False
    value: str | None = None

    @property
    def family(self) -> int:
        return 2 if self.descendant else 3 if self.value is not None else 1


def parse(text: str) -> PathQuery:
    m = re.fullmatch(r"(//?)(.*?)(?:\[\s*text\(\)\s*=\s*(?:'([^']*)'|\"([^\"]*)\")\s*\])?", text.strip())
    if not m or not m[2]:
        raise ValueError(f"not a label path query: {text!r}")
    value = m[3] if m[3] is not None else m[4]
    if "//" in m[2]:
        ends = m[2].split("//")
        if len(ends) != 2 or any("/" in x or "=>" in x or not x for x in ends) or m[1] != "//" or value is not None:
            raise ValueError(f"a descendant query has two labels: {text!r}")
        return PathQuery(tuple(ends), descendant=True)
    steps = tuple(x for part in m[2].split("/") for x in part.split("=>"))
    if not all(steps):
        raise ValueError(f"empty step in {text!r}")
    return PathQuery(steps, anchored=m[1] == "/", value=value)


def is_suffix(short: Path, long: Path) -> bool:
    return len(short) <= len(long) and long[len(long) - len(short) :] == short


def is_subpath(short: Path, long: Path) -> bool:
    return any(long[i : i + len(short)] == short for i in range(len(long) - len(short) + 1))


def subpaths(path: Path) -> set[Path]:
    """The distinct contiguous subpaths."""
    return {path[i:j] for i in range(len(path)) for j in range(i + 1, len(path) + 1)}


def longest_suffix(path: Path, members) -> Path:
    """The longest suffix of ``path`` in ``members``; () if there is none."""
    return next((path[i:] for i in range(len(path)) if path[i:] in members), ())


def steps_of(dotted: Column) -> Column:
    return F.split(dotted, r"\.")


def dotted(steps: Column) -> Column:
    return F.array_join(steps, ".")


def contains_col(long: Column, short: Column) -> Column:
    """True if the array ``short`` is a contiguous part of ``long``."""
    last = F.size(long) - F.size(short)
    return (last >= 0) & F.exists(F.sequence(F.lit(0), F.greatest(last, F.lit(0))), lambda i: F.slice(long, i + 1, F.size(short)) == short)


def is_suffix_col(short: Column, long: Column) -> Column:
    return (F.size(short) <= F.size(long)) & (F.slice(long, F.greatest(F.size(long) - F.size(short), F.lit(0)) + 1, F.greatest(F.size(short), F.lit(1))) == short)


def subpaths_col(steps: Column) -> Column:
    """The distinct contiguous subpaths of an array, as arrays."""
    n = F.size(steps)
    every = F.flatten(F.transform(F.sequence(F.lit(1), n), lambda i: F.transform(F.sequence(F.lit(1), n - i + 1), lambda k: F.slice(steps, i, k))))
    return F.when(n > 0, F.array_distinct(every)).otherwise(F.array().cast("array<array<string>>"))
