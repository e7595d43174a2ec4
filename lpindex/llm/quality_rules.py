"""Quality rules with risk-controlled thresholds; built-in functions only.

Every text gets base counts over its words (runs of anything but space and control white space) and a
few rule scores, integers for each thousand.  A rule rejects where its score lies above a cutoff, and
each stratum has its own cutoffs.  They are learnt from labelled texts that are held out for this
alone: a cutoff is certified if the exact binomial test says that, at the chosen risk, fewer than
``risk`` of the good texts are rejected.  With n good texts of which k are rejected, that is
P(Bin(n, risk share) <= k) <= delta share, the inverted Clopper-Pearson bound.  The risk is divided among
the rules (a union bound over what they reject); delta is divided among strata and rules
(Bonferroni).  Along a rule's fixed grid, tests run from the mildest cutoff on and stop at the first that
fails (fixed-sequence testing), which needs no further correction.  So with probability
1 - delta, in no stratum more than ``risk`` of the good texts are rejected.

Rules without a certified cutoff reject nothing, and neither do those of strata without labels.

Defined results: null and empty texts have no words, hence fail the base rule; null strata are a
stratum of their own; null labels teach nothing; equal rows get equal results; input columns named
like a result are replaced.  An empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lpindex.llm.common import clear, table

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
#: Scores for each thousand: what a rule looks at, from the base counts.
RULES = {
    "symbols": lambda: 1000 * F.col("n_symbols"),
    "dup_lines": lambda: 20000 * F.col("n_dup_lines"),
    "repeats": lambda: 1000 * F.col("n_repeat_words"),
}
#: Cutoffs from the mildest on; fixed before any label is seen.
GRID = (2000, 1500, 1200, 1000, 800, 700, 600, 500, 400, 350, 300, 250, 200, 175, 150, 125, 100, 80, 60, 50, 40, 30, 20, 15, 10, 5)
SPACE = r"[\x20\x09-\x0D]+"


def rule_score(name: str) -> Column:
    return F.coalesce(F.floor(RULES[name]() / F.greatest(F.col("n_words"), F.lit(1))), F.lit(0)).cast("long")


def base_counts(text: Column) -> dict[str, Column]:
    """n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words of a text."""
    body = F.coalesce(text, F.lit(""))
    words = F.filter(F.split(body, SPACE), lambda w: w != "")
    lines = F.transform(F.filter(F.split(body, r"\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")), lambda x: F.xxhash64(x))
    hashed = F.transform(words, lambda w: F.xxhash64(w))
    return {
        "n_words": F.size(words).cast("long"),
        "word_chars": F.aggregate(words, F.lit(0).cast("long"), lambda acc, w: acc + F.length(w)),
        "n_symbols": (F.length(body) - F.length(F.regexp_replace(body, r"[#*$%&|<>]", ""))).cast("long"),
        "n_dup_lines": (F.size(lines) - F.size(F.array_distinct(lines))).cast("long"),
        "__hashed": hashed,
    }


def _repeat_words(hashed: Column, width: int = 5) -> Column:
    """Words in windows that occur twice or more; expects the array of word hashes."""
    n = F.size(hashed)
    at = lambda i: F.xxhash64(*[F.get(hashed, i + j) for j in range(width)])
    return F.when(n >= width, F.transform(F.sequence(F.lit(0), F.greatest(n - width, F.lit(0))), at)).otherwise(F.array().cast("array<bigint>"))


def features(docs: DataFrame, text: str = "text", width: int = 5) -> DataFrame:
    """``docs`` with the base counts.

    Windows are compared by their 64-bit hashes.  Only texts in which one repeats go on to the sort
    that finds where the repeats are.
    """
    got = base_counts(F.col("__body"))
    source = clear(docs.withColumn("__body", F.col(text)), *COUNTS)
    names = [c for c in source.columns if c != "__body"]
    counted = source.select(*names, *[c.alias(k) for k, c in got.items()])
    windowed = counted.withColumn("__win", _repeat_words(F.col("__hashed"), width))
    # (hash, place) in order: a window repeats if a neighbour has its hash.
    pairs = F.array_sort(F.transform("__win", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    ordered = F.transform(F.array(pairs), lambda s: F.filter(s, lambda x, i: (F.get(s, i - 1)["h"] == x["h"]) | (F.get(s, i + 1)["h"] == x["h"])))
    places = F.sort_array(F.transform(F.element_at(ordered, 1), lambda x: x["i"]))
    covered = F.aggregate(
        places,
        F.struct(F.lit(0).cast("long").alias("n"), F.lit(-1_000_000).cast("long").alias("last")),
        lambda acc, x: F.struct((acc["n"] + F.least(F.lit(width).cast("long"), x.cast("long") - acc["last"])).alias("n"), x.cast("long").alias("last")),
        lambda acc: acc["n"],
    )
    repeats = F.when(F.size(F.array_distinct("__win")) < F.size("__win"), covered).otherwise(F.lit(0).cast("long"))
    return windowed.select(*names, *COUNTS[:4], repeats.alias("n_repeat_words"))


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def most_rejected(n: int, risk: float, delta: float) -> int:
    """The largest k with P(Bin(n, risk) <= k) <= delta; -1 if there is none."""
    total, k = 0.0, -1
    for j in range(n + 1):
        total += math.exp(math.lgamma(n + 1) - math.lgamma(j + 1) - math.lgamma(n - j + 1) + j * math.log(risk) + (n - j) * math.log1p(-risk))
        if total > delta:
            break
        k = j
    return k


def thresholds(counted: DataFrame, labels: DataFrame, stratum: str = "lang", label: str = "quality", key: str = "doc_id", risk: float = 0.02, delta: float = 0.05, max_strata: int = 10_000) -> list[tuple]:
    """The certified cutoffs: (stratum, rule, cutoff), at most ``max_strata`` strata with labels."""
    good = labels.where((F.col(label) == 1) & F.col(key).isNotNull()).select(F.col(key).alias("__k")).distinct()
    held = counted.where(~base_failed()).join(good, F.col(key) == F.col("__k"), "left_semi")
    # How many cutoffs each rule's score exceeds; texts are counted by that number.
    grid = F.array(*[F.lit(t) for t in GRID])
    over = lambda score: F.size(F.filter(grid, lambda t: score > t))
    steps = F.explode(F.array(*[F.struct(F.lit(r).alias("rule"), over(rule_score(r)).alias("over")) for r in RULES]))
    per = held.select(F.col(stratum).cast("string").alias("__s"), steps.alias("x")).groupBy("__s", "x.rule", "x.over").count()
    most = max_strata * len(RULES) * (len(GRID) + 1)
    rows = per.limit(most + 1).collect()  # a histogram for each stratum, not its texts
    strata: dict = {}
    for row in rows:
        strata.setdefault(row["__s"], {r: [0] * (len(GRID) + 1) for r in RULES})[row["rule"]][row["over"]] += row["count"]
    if len(rows) > most or len(strata) > max_strata:
        raise ValueError(f"more than {max_strata} strata: choose a coarser one")
    out = []
    for name, counts in strata.items():
        allowed = most_rejected(sum(counts[next(iter(RULES))]), risk / len(RULES), delta / (len(RULES) * len(strata)))
        for r in RULES:
            best = None
            for i, t in enumerate(GRID):
                # Cutoffs fall, so whoever exceeds the i-th exceeds all that follow.
                if sum(counts[r][len(GRID) - i :]) > allowed:
                    break
                best = t
            if best is not None:
                out.append((name, r, best))
    return out


def judge(docs: DataFrame, labels: DataFrame, text: str = "text", stratum: str = "lang", keep_text: bool = True, **options) -> DataFrame:
    """``docs`` with the base counts, base_failed and kept."""
    source = clear(docs, *[c for c in (*COUNTS, "base_failed", "kept") if c not in (text, stratum)])
    counted = features(source.withColumn("__stratum", F.col(stratum)), text)
    counted = table(counted if keep_text else counted.drop(text))
    cutoffs = thresholds(counted, labels, "__stratum", **options)
    held = docs.sparkSession.createDataFrame(cutoffs, "__s string, rule string, cutoff long").groupBy("__s").agg(*[F.max(F.when(F.col("rule") == r, F.col("cutoff"))).alias(f"__c_{r}") for r in RULES])
    # At most max_strata rows: broadcast.
    joined = counted.join(F.broadcast(held), F.col("__stratum").cast("string").eqNullSafe(F.col("__s")), "left")
    rejected = F.lit(False)
    for r in RULES:
        rejected = rejected | F.coalesce(rule_score(r) > F.col(f"__c_{r}"), F.lit(False))
    names = [c for c in counted.columns if c not in ("__stratum", *COUNTS)]
    return joined.select(*names, *COUNTS, base_failed().alias("base_failed"), (~base_failed() & ~rejected).alias("kept"))
