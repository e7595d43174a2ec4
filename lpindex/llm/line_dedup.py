"""Line dedup by a deletion-neighbourhood join; built-in functions only.

Lines are split at line feeds; a line is the sequence of its words (runs of anything but space and control
white space), so white space doesn't count.  A line goes if an earlier one, in the order of
(document id, line number), has the same words or, for lines of ``min_words`` words or more, is
within one word edit (a word changed, put in or left out).  Whether the earlier line itself stays
doesn't matter.  Lines without words stay.

1. Equal lines meet by two 64-bit hashes of their words; counts and first places are pre-aggregated.
2. A line can only be one edit from another if they share their first or last half (of the shorter
   one's words).  Lines whose half keys nobody shares are done: this keeps the neighbourhood small.
3. The others emit all variants within the edit bound as hashed keys: the line itself and the
   line without each one of its words.  Lines that agree without their i-th word are one change apart; a whole
   line that equals a variant of another is one word short of it.  Each group of equal variants is
   reduced to its earliest line, so no pairs are listed within a group, however large.
4. The edit distance of each line to the earliest of its group is verified on the words.
5. The numbers of the lines to drop go back to their documents.

Defined results: null texts stay null (no lines); documents with a null id come last in the order;
of equal (id, text) rows each is treated alike; input columns named like a result are replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lpindex.llm.common import clear, table

RESULTS = ("n_lines", "n_removed")
_SPACE, _BLANK = r"[\x20\x09-\x0D]+", " \t\n\x0b\x0c\r"
_DOC = ["__id", "__h1", "__h2"]
_LINE = ["k1", "k2"]
#: Fixed number of hash classes that a broadcast filter may have.
SPOTS = 1 << 20


def words_of(line: Column) -> Column:
    return F.split(F.btrim(line, F.lit(_BLANK)), _SPACE)


def _place(no: Column) -> Column:
    return F.struct(F.col("__id").isNull().alias("n"), F.col("__id").alias("i"), F.col("__h1").alias("h1"), F.col("__h2").alias("h2"), no.alias("no"))


def _bodies(docs: DataFrame, text: str, key: str) -> DataFrame:
    body = F.col(text)
    return docs.select("*", F.col(key).alias("__id"), F.xxhash64(body).alias("__h1"), F.xxhash64(F.lit(99), body).alias("__h2"))


def _half_keys(h: Column) -> Column:
    """Keys of the first and last halves that a line one edit away could share."""
    n = F.size(h)
    sides = lambda m: [F.xxhash64(F.lit(1), m, F.slice(h, F.lit(1), m)), F.xxhash64(F.lit(2), m, F.slice(h, n - m + 1, m))]
    low, high = F.floor((n - 1) / 2).cast("int"), F.floor(n / 2).cast("int")
    return F.when(low == high, F.array(*sides(low))).otherwise(F.array(*sides(low), *sides(high)))


def _one_edit(a: Column, b: Column) -> Column:
    """True if the word sequences are one edit apart or equal; b has as many words as a, or one fewer or more."""
    agree = F.zip_with(F.slice(a, 1, F.least(F.size(a), F.size(b))), F.slice(b, 1, F.least(F.size(a), F.size(b))), lambda x, y: x == y)
    at = F.array_position(agree, F.lit(False)).cast("int")
    i = F.when(at == 0, F.least(F.size(a), F.size(b)) + 1).otherwise(at)
    rest = lambda x, j: F.slice(x, j, F.size(x) + 1)
    return (
        F.when(F.size(a) == F.size(b), rest(a, i + 1) == rest(b, i + 1))
        .when(F.size(a) == F.size(b) + 1, rest(a, i + 1) == rest(b, i))
        .when(F.size(b) == F.size(a) + 1, rest(b, i + 1) == rest(a, i))
        .otherwise(F.lit(False))
    )


def line_table(docs: DataFrame, text: str = "text", key: str = "doc_id", min_words: int = 5) -> DataFrame:
    """A row for each line that has words: its document, number, hashes and half keys."""
    lines = _bodies(docs.select(F.col(key), F.col(text)), text, key).select(*_DOC, F.posexplode(F.split(F.col(text), "\n")).alias("no", "line"))
    worded = lines.where(F.btrim("line", F.lit(_BLANK)) != "").select(*_DOC, "no", words_of(F.col("line")).alias("w"))
    hashed = worded.select(*_DOC, "no", F.transform("w", lambda x: F.xxhash64(x)).alias("h"))
    halves = F.when(F.size("h") >= min_words, _half_keys(F.col("h")))
    return hashed.select(*_DOC, "no", F.xxhash64("h").alias("k1"), F.xxhash64(F.lit(7), "h").alias("k2"), halves.alias("halves"))


def near_lines(docs: DataFrame, lines: DataFrame, known: DataFrame, text: str, key: str) -> DataFrame:
    """(k1, k2) of the lines that are one edit from an earlier one.  ``lines``: a row a line; ``known``: k1, k2, first of all distinct lines."""
    side = F.element_at(F.array(F.lit("first"), F.lit("last")), (F.col("at") % 2 + 1).cast("int"))
    halves = lines.where("halves is not null").select("k1", F.posexplode("halves").alias("at", "half"))
    # Tables before joins, and sort-merge at every size: both sides are then shuffled by the join itself, and Spark can split hot keys.
    shared = table(halves.groupBy("half").agg(F.min("k1").alias("a"), F.max("k1").alias("b")).where("a <> b").select("half"))
    matched = halves.join(shared.hint("merge"), "half").groupBy("k1").agg(F.max(side == "first").alias("same_first"), F.max(side == "last").alias("same_last"))
    place = [F.col("first.i").alias("__id"), F.col("first.h1").alias("__h1"), F.col("first.h2").alias("__h2"), F.col("first.no").alias("no")]
    open_lines = table(known.join(table(matched).hint("merge"), "k1").select(*_LINE, "first", *place, "same_first", "same_last"))
    # Their words: the documents they are first seen in are read again.
    spot = F.pmod(F.col("__h1"), F.lit(SPOTS))
    hosts = _bodies(docs.select(F.col(key), F.col(text)), text, key).join(F.broadcast(open_lines.select(spot.alias("__spot")).distinct()), spot == F.col("__spot"), "left_semi")
    split = hosts.select(*_DOC, F.posexplode(F.split(F.col(text), "\n")).alias("no", "line"))
    same = [split["__id"].eqNullSafe(open_lines["__id"]), split["__h1"] == open_lines["__h1"], split["__h2"] == open_lines["__h2"], split["no"] == open_lines["no"]]
    found = split.join(open_lines, same).select(*_LINE, "first", "same_first", "same_last", "line").dropDuplicates(_LINE)
    # Ids that follow the order of first places.
    placed = table(found.orderBy("first").select(F.monotonically_increasing_id().alias("lid"), *_LINE, "same_first", "same_last", words_of(F.col("line")).alias("w")))

    # A line's hash joins those of (place, word); without its i-th word, the words behind move up one place.
    # From one variant to the next two terms change, so all of them cost one pass.
    joined = lambda x: F.aggregate(x, F.lit(0).cast("long"), lambda acc, y: acc.bitwiseXOR(y))
    whole_of = joined(F.transform("w", lambda x, j: F.xxhash64(j, x)))
    first_cut = joined(F.transform(F.slice("w", F.lit(2), F.size("w")), lambda x, j: F.xxhash64(j, x)))
    turns = F.transform(F.slice("w", F.lit(2), F.size("w")), lambda x, j: F.xxhash64(j, F.get("w", j)).bitwiseXOR(F.xxhash64(j, x)))
    cuts = F.aggregate(turns, F.array(first_cut), lambda acc, x: F.concat(acc, F.array(F.element_at(acc, -1).bitwiseXOR(x))))
    h = placed.select("lid", "same_first", "same_last", F.size("w").alias("n"), whole_of.alias("whole"), cuts.alias("cuts"))
    whole = h.select("lid", F.col("n").alias("m"), F.col("whole").alias("v"))
    # An edit behind the shared first half, or before the shared last half: the other words needn't be tried.
    half = F.floor((F.col("n") - 1) / 2)
    cut = h.select("lid", (F.col("n") - 1).alias("m"), "n", "same_first", "same_last", F.posexplode("cuts").alias("i", "v"))
    cut = table(cut.where((F.col("same_first") & (F.col("i") >= half)) | (F.col("same_last") & (F.col("i") <= F.col("n") - 1 - half))).select("lid", "m", "i", "v"))

    changed = table(cut.groupBy("v", "m", "i").agg(F.min("lid").alias("lead"), F.max("lid").alias("last")).where("lead < last").drop("last"))
    pairs = cut.join(changed.hint("merge"), ["v", "m", "i"]).where("lead < lid").select("lid", "lead")
    # A whole line that is a variant of another: the later one of the two goes.  A variant equals one whole line at most.
    short = cut.select("v", "m", F.col("lid").alias("x")).join(table(whole).hint("merge"), ["v", "m"])
    pairs = pairs.union(short.groupBy("lid").agg(F.min("x").alias("lead")).where("lead < lid"))
    pairs = table(pairs.union(short.where("lid < x").select(F.col("x").alias("lid"), F.col("lid").alias("lead"))).distinct())
    a, b = placed.select("lid", *_LINE, F.col("w").alias("wa")), placed.select(F.col("lid").alias("lead"), F.col("w").alias("wb"))
    return pairs.join(b, "lead").join(a, "lid").where(_one_edit(F.col("wa"), F.col("wb"))).select(*_LINE).distinct()


def dedup(docs: DataFrame, text: str = "text", key: str = "doc_id", min_words: int = 5, near: bool = True) -> DataFrame:
    """``docs`` with repeated lines cut out of ``text``; adds n_lines (with words or not) and n_removed."""
    docs = clear(docs, *[r for r in RESULTS if r not in (text, key)])
    lines = table(line_table(docs, text, key, min_words))
    place = _place(F.col("no"))
    known = table(lines.groupBy(*_LINE).agg(F.min(place).alias("first"), F.count(F.lit(1)).alias("times")))
    if near:
        gone = near_lines(docs, lines, known, text, key).select(*_LINE, F.lit(True).alias("near"))
        marked = known.join(table(gone), _LINE, "left")
    else:
        marked = known.withColumn("near", F.lit(None).cast("boolean"))
    flags = table(marked.where("times > 1 or near").select(*_LINE, F.coalesce("near", F.lit(False)).alias("near"), "first"))
    hit = lines.drop("halves").join(flags.hint("merge"), _LINE).where("near or first <> struct(__id is null as n, __id as i, __h1 as h1, __h2 as h2, no as no)")
    drops = hit.groupBy(*_DOC).agg(F.collect_set("no").alias("__drop"))
    drops = table(drops.select(F.col("__id").alias("__di"), F.col("__h1").alias("__d1"), F.col("__h2").alias("__d2"), "__drop"))
    body = _bodies(docs, text, key)
    # Documents that lose nothing needn't be shuffled; a fixed number of hash classes tells most of them.
    spot = F.pmod(F.col("__h1"), F.lit(SPOTS))
    marked = body.join(F.broadcast(drops.select(F.pmod(F.col("__d1"), F.lit(SPOTS)).alias("__spot")).distinct()), spot == F.col("__spot"), "left")
    named = [*docs.columns, *_DOC]
    calm = marked.where("__spot is null").select(*named, F.lit(None).cast("array<int>").alias("__drop"))
    near_ = marked.where("__spot is not null").select(*named)
    same = near_["__id"].eqNullSafe(drops["__di"]) & (near_["__h1"] == drops["__d1"]) & (near_["__h2"] == drops["__d2"])
    joined = calm.unionByName(near_.join(drops, same, "left").select(*named, "__drop"))
    kept = F.array_join(F.filter(F.split(F.col(text), "\n"), lambda x, i: ~F.array_contains(F.col("__drop"), i)), "\n")
    n_lines = F.when(F.col(text).isNull(), F.lit(0)).otherwise(F.size(F.split(F.col(text), "\n"))).cast("long")
    n_removed = F.coalesce(F.size("__drop"), F.lit(0)).cast("long")
    fixed = F.when(F.col("__drop").isNotNull(), kept).otherwise(F.col(text)).alias(text)
    return joined.select(*[fixed if c == text else F.col(c) for c in docs.columns], n_lines.alias("n_lines"), n_removed.alias("n_removed"))


def drop_lines(docs: DataFrame, text: str = "text", key: str = "doc_id", length: str = "n_chars", **options) -> DataFrame:
    """``docs`` with repeated lines cut out of ``text``; of the other columns only ``length``, if there is one, follows the new text."""
    others = [c for c in docs.columns if c not in (text, key)]
    held = [F.struct(*[F.col(f"`{c}`") for c in others]).alias("__others")] if others else []
    out = dedup(docs.select(F.col(key).alias("__key"), F.col(text).alias("__text"), *held), text="__text", key="__key", **options)
    fixed = {text: F.col("__text"), key: F.col("__key"), length: F.length("__text").cast(docs.schema[length].dataType) if length in docs.columns else None}
    return out.select(*[fixed[c].alias(c) if c in fixed else F.col(f"__others.`{c}`").alias(c) for c in docs.columns])
