"""Near-duplicate texts by ProbMinHash sketches, banding and exact verification.

A text's shingles are its windows of five words (all its words if it has fewer).  Every shingle is a
Poisson process whose rate is its weight: its arrivals, a fixed function of its hash, come after
exponential gaps and each falls into a random one of ``bands * rows`` registers, which keep the
earliest.  A shingle stops as soon as its next arrival comes after every register's earliest (early
termination), so a text of n shingles takes about n + m ln m arrivals and not n * m.  Two
registers hold the same shingle with the probability Jaccard similarity of the weighted sets; with
``weights="set"`` (all equal), that is the Jaccard similarity of the sets.

Texts with a band in common are candidates.  Exact copies meet first and take part once.  Verified links (exact Jaccard
similarity of shingle sets, 0.8 or more) make classes, in three rounds.  The smallest text leads its bucket; every text is
paired with the one that leads most of its buckets.  Then, in crowded buckets that still hold several classes, the text that
shares most with others leads, and the others are paired with it.  These two make a number of pairs in proportion to the buckets and
leave little to the third, which compares all candidates that are still in different classes: those of small buckets
one by one, crowds in blocks by products of shingle matrices, after texts are left out that can't reach the threshold
with the shingles that other classes of the block hold.  No candidate is left out: a crowd of n texts, m of them
outside its largest class, costs n * m comparisons at most.  With 32 bands of 4 rows, a
pair at similarity 0.8 shares no band with probability (1 - 0.8**4)**32 = 5e-8.

Defined results: null texts are never duplicates; equal texts, the empty one included, are; texts
without words are otherwise alone; of repeated rows (same id and text) one stays; the
representative is the one with the smallest id (nulls last).  Input columns named like a result are replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lpindex.llm import bytehash as H
from lpindex.llm.common import map_texts, packed, table

_GOLD = 0x9E3779B97F4A7C15
#: Pairs of buckets of so many texts are listed; larger ones are compared in blocks of about so many texts and shingles.
SMALL, BLOCK, BLOCK_SHINGLES = 8, 1024, 1 << 20
#: Shingles of so many texts of a block are counted pair by pair, others by matrix products of so many columns.
RARE, COLUMNS = 16, 4096


def shingles(data: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Text numbers and hashes of the windows of k words; shorter texts that have words are one window."""
    s, e, owner = H.words(data, offsets)
    if not len(s):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    h = H.word_hashes(data, s, e)
    at, win = H.windows(h, owner, k)
    own = owner[at]
    count = np.bincount(owner, minlength=len(offsets) - 1)
    short = np.flatnonzero((count > 0) & (count < k))
    if len(short):
        first = np.searchsorted(owner, short)
        extra = H.spans(H.prefix(h), first, first + count[short])
        own, win = np.concatenate([own, short]), np.concatenate([win, extra])
        order = np.argsort(own, kind="stable")
        own, win = own[order], win[order]
    return own, win


def distinct(own: np.ndarray, win: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Text numbers, shingles in order and how often they occur."""
    order = np.lexsort((win, own))
    own, win = own[order], win[order]
    new = np.ones(len(own), bool)
    new[1:] = (own[1:] != own[:-1]) | (win[1:] != win[:-1])
    at = np.flatnonzero(new)
    return own[at], win[at], np.diff(np.append(at, len(own)))


def prob_min_hash(own: np.ndarray, elements: np.ndarray, weights: np.ndarray | None, n: int, m: int) -> np.ndarray:
    """Registers of n texts: for each, the shingle of the earliest arrival (m a power of two)."""
    earliest = np.full(n * m, np.inf)
    held = np.zeros(n * m, np.uint64)
    last = np.full(n, np.inf)
    element, owner = elements, own
    time = np.zeros(len(own))
    rate = None if weights is None else weights.astype(float)
    k = 0
    while len(element):
        r = H.mix(element + np.uint64(k * _GOLD % 2**64))
        gap = -np.log1p(-(r >> np.uint64(11)).astype(np.float64) * 2.0**-53)
        time = time + (gap if rate is None else gap / rate)
        on = time < last[owner]
        element, owner, time, r = element[on], owner[on], time[on], r[on]
        rate = None if rate is None else rate[on]
        slot = owner * m + (r & np.uint64(m - 1)).astype(np.int64)
        np.minimum.at(earliest, slot, time)
        won = earliest[slot] == time
        held[slot[won]] = element[won]
        if k < 16 or k % 8 == 0:
            last = earliest.reshape(n, m).max(axis=1)
        k += 1
    return held.reshape(n, m)


def sketches(docs: DataFrame, text: str, keep: list[str], bands: int = 32, rows: int = 4, k: int = 5, weights: str = "set") -> DataFrame:
    """``keep`` and the hashes of the bands (none for texts without words)."""
    m = bands * rows
    if m & (m - 1):
        raise ValueError("bands * rows must be a power of two")

    def work(data, offsets):
        n = len(offsets) - 1
        own, win = shingles(data, offsets, k)
        rate = None
        if weights == "tf":
            own, win, rate = distinct(own, win)
        some = np.unique(own)
        held = prob_min_hash(np.searchsorted(some, own), win, rate, len(some), m)
        key = np.full((len(some), bands), 1, np.uint64) * np.arange(1, bands + 1, dtype=np.uint64)
        for j in range(rows):
            key = H.mix(key * np.uint64(31) + held[:, j * bands : (j + 1) * bands])
        size = np.zeros(n, np.int64)
        size[some] = bands
        return {"bands": pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(size)), pa.int32()), pa.array(key.reshape(-1).view(np.int64)))}

    return map_texts(docs, text, [T.StructField("bands", T.ArrayType(T.LongType()))], work, keep)


def shingle_sets(docs: DataFrame, text: str, keep: list[str], k: int = 5) -> DataFrame:
    def work(data, offsets):
        own, win, _ = distinct(*shingles(data, offsets, k))
        cut = np.searchsorted(own, np.arange(len(offsets)))
        return {"shingles": pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(win.view(np.int64)))}

    return map_texts(docs, text, [T.StructField("shingles", T.ArrayType(T.LongType()))], work, keep)


def components(edges: DataFrame, most: int | None = None) -> DataFrame:
    """(id, comp): the smallest id of the component, for every id of the edges (a, b), at most ``most`` of them; labels jump as they spread."""
    most = None if most is None else 2 * most
    both = table(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), most)
    label = table(both.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("m")).select("id", F.least("id", "m").alias("comp")), most)
    while True:
        near = both.join(label.select(F.col("id").alias("b"), "comp"), "b").groupBy(F.col("a").alias("id")).agg(F.min("comp").alias("m"))
        spread = label.join(near, "id").select("id", F.least("comp", "m").alias("c1"), "comp")
        of = label.select(F.col("id").alias("c1"), F.col("comp").alias("c2"))
        new = table(spread.join(of, "c1").select("id", F.least("c1", "c2").alias("new"), "comp"), most)
        label, moved = new.select("id", F.col("new").alias("comp")), new.where("new <> comp")
        if moved.isEmpty():
            return label


def _links(pairs: DataFrame, sets: DataFrame, threshold: tuple[int, int]) -> DataFrame:
    """The pairs (a, b) whose shingle sets are similar enough.  A text in many pairs is copied for each 256 of them."""
    load = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / 256).cast("int").alias("chunks"))
    load = table(load, pairs.count())
    left = sets.join(load, sets.tid == load.a).select("a", F.col("shingles").alias("sa"), F.explode(F.sequence(F.lit(1), "chunks")).alias("chunk"))
    right = pairs.join(load, "a").withColumn("chunk", 1 + F.pmod(F.xxhash64("b"), F.col("chunks")).cast("int")).drop("chunks")
    right = right.join(sets.select(F.col("tid").alias("b"), F.col("shingles").alias("sb")), "b")
    up, down = threshold
    common = F.size(F.array_intersect("sa", "sb"))
    sized = right.join(left, ["a", "chunk"]).select("a", "b", common.alias("x"), F.size("sa").alias("na"), F.size("sb").alias("nb"))
    return sized.where((F.col("x") > 0) & (down * F.col("x") >= up * (F.col("na") + F.col("nb") - F.col("x")))).select("a", "b")


def _crowd_links(rows: pa.Table, up: int, down: int) -> pa.Table:
    """Links between the classes of a block's two parts (one, if lo = hi), as few as join the same classes."""
    col = lambda c: rows.column(c).to_numpy()
    tid, comp, part, lo, hi = col("tid"), col("comp"), col("part"), rows.column("lo")[0].as_py(), rows.column("hi")[0].as_py()
    lists = rows.column("shingles").combine_chunks()
    size = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    own = np.repeat(np.arange(len(tid)), size)
    order = np.argsort(lists.flatten().to_numpy(zero_copy_only=False), kind="stable")
    own, win = own[order], lists.flatten().to_numpy(zero_copy_only=False)[order]
    while len(own):
        # x shingles in common with one of the others are at least the threshold's part of a text's own.
        first = np.flatnonzero(np.append(True, win[1:] != win[:-1]))
        apart = np.minimum.reduceat(comp[own], first) < np.maximum.reduceat(comp[own], first)
        count = np.diff(np.append(first, len(win)))
        shared = np.repeat(apart, count)
        able = down * np.bincount(own[shared], minlength=len(tid)) >= up * size
        stays = shared & able[own]
        if stays.all():
            break
        own, win = own[stays], win[stays]
    found: list[tuple[int, int]] = []
    if len(own):
        some = np.unique(own)
        left, right = some[part[some] == lo], some[part[some] == hi]
        place = np.full((2, len(tid)), -1)
        place[0, left], place[1, right] = np.arange(len(left)), np.arange(len(right))
        shape = (len(left), len(right))
        common = np.zeros(shape, np.int64)
        number = np.repeat(np.arange(len(first)), count)
        rare = count[number] <= RARE
        few, few_number = own[rare], number[rare]
        for step in range(1, RARE):
            same = few_number[step:] == few_number[:-step]
            if not same.any():
                break
            x, y = few[:-step][same], few[step:][same]
            for i, j in ((x, y), (y, x)):
                r, c = place[0, i], place[1, j]
                on = (r >= 0) & (c >= 0)
                common += np.bincount(r[on] * shape[1] + c[on], minlength=shape[0] * shape[1]).reshape(shape)
        many, column = own[~rare], np.unique(number[~rare], return_inverse=True)[1]
        for start in range(0, int(column.max()) + 1 if len(column) else 0, COLUMNS):
            inside = slice(*np.searchsorted(column, [start, start + COLUMNS]))
            wide = np.zeros((len(tid), COLUMNS), np.float32)
            wide[many[inside], column[inside] - start] = 1
            common += (wide[left] @ wide[right].T).astype(np.int64)
        every = size[left][:, None] + size[right] - common
        i, j = np.nonzero((comp[left][:, None] != comp[right]) & (common > 0) & (down * common >= up * every))
        ends = np.sort(np.stack([comp[left[i]], comp[right[j]]], axis=1), axis=1)
        head: dict[int, int] = {}

        def root(x: int) -> int:
            while (above := head.get(x, x)) != x:
                head[x] = x = head.get(above, above)
            return x

        for a, b in np.unique(ends, axis=0).tolist():
            if (ra := root(a)) != (rb := root(b)):
                head[max(ra, rb)] = min(ra, rb)
                found.append((a, b))
    return pa.table({"a": pa.array([a for a, _ in found], pa.int64()), "b": pa.array([b for _, b in found], pa.int64())})


def _apart(members: DataFrame, label: DataFrame) -> DataFrame:
    """(band, tid, n, comp) of the buckets that hold several classes."""
    of = table(members.join(label.withColumnRenamed("id", "tid"), "tid", "left").select("band", "tid", "n", F.coalesce("comp", "tid").alias("comp")))
    several = of.groupBy("band").agg(F.min("comp").alias("c1"), F.max("comp").alias("c2")).where("c1 < c2").select("band")
    return table(of.join(several, "band", "left_semi"))


def _joined(label: DataFrame, links: DataFrame) -> DataFrame:
    """The labels after more links; only the classes that these join change."""
    of = label.withColumnRenamed("comp", "c")
    ends = links.join(of.withColumnRenamed("id", "a").withColumnRenamed("c", "ca"), "a", "left").join(of.withColumnRenamed("id", "b").withColumnRenamed("c", "cb"), "b", "left")
    ends = ends.select("a", "b", F.coalesce("ca", "a").alias("ca"), F.coalesce("cb", "b").alias("cb"))
    n = links.count()
    joined = components(ends.select(F.col("ca").alias("a"), F.col("cb").alias("b")), n).select(F.col("id").alias("c"), F.col("comp").alias("new"))
    every = of.select("id", "c").union(ends.select("a", "ca")).union(ends.select("b", "cb")).distinct()
    return table(every.join(joined, "c", "left").select("id", F.coalesce("new", "c").alias("comp")), label.count() + 2 * n)


def _lead_pairs(crowds: DataFrame) -> DataFrame:
    """Each text of another class with the text of its bucket whose buckets are the largest: the centre of many copies, if there is one."""
    weighed = crowds.join(crowds.groupBy("tid").agg(F.sum("n").alias("w")), "tid")
    leads = weighed.groupBy("band").agg(F.max(F.struct("w", "tid", "comp")).alias("lead"))
    met = crowds.join(leads, "band").where("comp <> lead.comp")
    return met.select(F.col("lead.tid").alias("a"), F.col("tid").alias("b")).distinct()


def _small_pairs(small: DataFrame) -> DataFrame:
    """All pairs of different classes of small buckets."""
    held = small.groupBy("band").agg(F.collect_list(F.struct("tid", "comp")).alias("m"))
    both = held.select("m", F.explode("m").alias("x")).select("x", F.explode("m").alias("y"))
    return both.where("x.tid < y.tid and x.comp <> y.comp").select(F.col("x.tid").alias("a"), F.col("y.tid").alias("b")).distinct()


def _crowd_blocks(crowds: DataFrame, sets: DataFrame, threshold: tuple[int, int]) -> DataFrame:
    """Links between the classes of crowds.

    Of each bucket, the texts outside its largest class are compared with one another and with that class, whose own
    texts need no comparison.  Both sides are cut in parts; each two parts are a block of their own.
    """
    up, down = threshold
    held = crowds.groupBy("band", "comp").agg(F.count(F.lit(1)).alias("of"))
    main = table(held.groupBy("band").agg(F.max(F.struct("of", "comp")).alias("m")).select("band", F.col("m.comp").alias("main")))
    sized = crowds.join(sets.select("tid", F.size("shingles").alias("size")), "tid").join(main, "band").withColumn("inner", F.col("comp") == F.col("main"))
    sized = table(sized.select("band", "tid", "comp", "inner", "size"))
    parts = lambda of: F.ceil(F.greatest(F.count(F.when(of, 1)) / BLOCK, F.sum(F.when(of, F.col("size"))) / BLOCK_SHINGLES)).cast("int")
    cut = sized.join(table(sized.groupBy("band").agg(parts(~F.col("inner")).alias("r"), parts(F.col("inner")).alias("m"))), "band")
    draw = F.xxhash64(F.lit(7), "tid")
    cut = cut.withColumn("part", F.when(F.col("inner"), F.col("r") + F.pmod(draw, F.col("m"))).otherwise(F.pmod(draw, F.col("r"))).cast("int"))
    spread = cut.withColumn("other", F.explode(F.sequence(F.lit(0), F.when(F.col("inner"), F.col("r")).otherwise(F.col("r") + F.col("m")) - 1)))
    blocks = spread.select("band", "tid", "comp", "part", F.least("part", "other").alias("lo"), F.greatest("part", "other").alias("hi"))
    return blocks.join(sets, "tid").groupBy("band", "lo", "hi").applyInArrow(lambda rows: _crowd_links(rows, up, down), "a long, b long").distinct()


def _text_ids(body: Column) -> list[Column]:
    return [F.xxhash64(body).alias("__h1"), F.xxhash64(F.lit(99), body).alias("__h2")]


_KEYS = ["__h1", "__h2"]


def classes(docs: DataFrame, text: str = "text", key: str = "doc_id", bands: int = 32, rows: int = 4, k: int = 5, threshold: tuple[int, int] = (4, 5), weights: str = "set") -> DataFrame:
    """A row for each document: __id, __h1, __h2 (of the text; null for null texts), rep_id, rep_h1, rep_h2, n_same.

    ``rep_*`` is the representative of the document's class, n_same the number of rows with its id and text.
    """
    body = docs.select(F.col(key).alias("__id"), F.col(text).alias("__t")).select("__id", "__t", *[F.when(F.col("__t").isNotNull(), c).alias(n) for c, n in zip(_text_ids(F.col("__t")), _KEYS, strict=True)])
    sketched = table(sketches(body, "__t", ["__id", *_KEYS], bands, rows, k, weights))
    known = sketched.where("__h1 is not null")
    first = F.min(F.struct(F.col("__id").isNull().alias("n"), F.col("__id").alias("i")))
    texts = table(known.groupBy(*_KEYS).agg(first.alias("f"), F.first("bands").alias("bands")).select(*_KEYS, F.col("f.i").alias("first_id"), F.monotonically_increasing_id().alias("tid"), "bands"))

    exploded = texts.select("tid", F.explode("bands").alias("band"))
    # Written first, so that the join below shuffles both sides itself and Spark can split a hot band.
    buckets = exploded.groupBy("band").agg(F.min("tid").alias("lead"), F.max("tid").alias("last"), F.count(F.lit(1)).alias("n"))
    buckets = table(buckets.where("lead < last").select("band", "lead", "n"))
    members = table(exploded.join(buckets, "band"))
    wanted = members.select("tid").distinct().join(texts.select("tid", *_KEYS, "first_id"), "tid")
    # The texts that have a partner are read again; a fixed number of hash classes keeps most others out of the shuffle.
    spots = 1 << 18
    spot = F.pmod(F.col("__h1"), F.lit(spots))
    near = body.join(F.broadcast(wanted.select(spot.alias("__spot")).distinct()), spot == F.col("__spot"), "left_semi")
    same = [near[c] == wanted[c] for c in _KEYS] + [near["__id"].eqNullSafe(wanted["first_id"])]
    chosen = near.join(wanted, same).select("tid", "__t").dropDuplicates(["tid"])
    sets = table(shingle_sets(chosen, "__t", ["tid"], k))

    # The text that leads most of one's buckets is the likeliest to be similar: one pair for each text.
    pairs = table(members.where("tid <> lead").groupBy(F.col("tid").alias("b")).agg(F.mode("lead", True).alias("a")).select("a", "b"))
    links = table(_links(pairs, sets, threshold))
    label = components(links, links.count())
    crowds = _apart(members.where(F.col("n") > SMALL), label)
    second = table(_lead_pairs(crowds).join(pairs, ["a", "b"], "left_anti"))
    label = _joined(label, table(_links(second, sets, threshold)))
    # All other candidates of different classes: whatever the rounds above have missed.
    rest = _apart(members, label)
    last = table(_small_pairs(rest.where(F.col("n") <= SMALL)).join(pairs, ["a", "b"], "left_anti"))
    links = _links(last, sets, threshold).union(_crowd_blocks(rest.where(F.col("n") > SMALL), sets, threshold))
    label = _joined(label, table(links))

    rank = F.min(F.struct(F.col("first_id").isNull().alias("n"), F.col("first_id").alias("i"), *_KEYS))
    placed = texts.drop("bands").join(label.withColumnRenamed("id", "tid"), "tid", "left").withColumn("comp", F.coalesce("comp", "tid"))
    heads = placed.groupBy("comp").agg(rank.alias("r"), F.count(F.lit(1)).alias("n"))
    merged = placed.join(label.select(F.col("id").alias("tid")), "tid", "left_semi").select("tid", "comp").join(table(heads.where("n > 1")), "comp")
    moved = merged.select("tid", F.col("r.i").alias("r_id"), F.col("r.__h1").alias("r_h1"), F.col("r.__h2").alias("r_h2"))
    reps = placed.join(moved, "tid", "left").select(*_KEYS, F.when(F.col("r_h1").isNull(), F.col("first_id")).otherwise(F.col("r_id")).alias("rep_id"), F.coalesce("r_h1", "__h1").alias("rep_h1"), F.coalesce("r_h2", "__h2").alias("rep_h2"))
    rows_ = sketched.drop("bands")
    copies = rows_.where("__h1 is not null").join(table(reps), _KEYS)
    alone = rows_.where("__h1 is null").select("__id", *_KEYS, F.col("__id").alias("rep_id"), F.lit(None).cast("long").alias("rep_h1"), F.lit(None).cast("long").alias("rep_h2"))
    return copies.unionByName(alone)


def is_representative() -> Column:
    """Of a row of ``classes``: null texts, and the class's representative itself."""
    return F.col("__h1").isNull() | (F.col("__id").eqNullSafe(F.col("rep_id")) & (F.col("__h1") == F.col("rep_h1")) & (F.col("__h2") == F.col("rep_h2")))


def keep_one(docs: DataFrame, text: str = "text", key: str = "doc_id", **options) -> DataFrame:
    """``docs`` with one document of each class; of repeated rows one stays.  Columns may have any names."""
    found = classes(docs, text, key, **options).where(F.col("__h1").isNotNull())
    per = found.withColumn("__keep", is_representative()).groupBy("__id", *_KEYS).agg(F.first("__keep").alias("__keep"), F.count(F.lit(1)).alias("__same"))
    odd = table(per.where(~F.col("__keep") | (F.col("__same") > 1)).select(F.col("__id").alias("__i"), F.col("__h1").alias("__o1"), F.col("__h2").alias("__o2"), "__keep", "__same"))
    body = packed(docs, text).select("__row", F.col(f"__row.`{key}`").alias("__id"), *[F.when(F.col("__text").isNotNull(), c).alias(n) for c, n in zip(_text_ids(F.col("__text")), _KEYS, strict=True)])
    joined = body.join(odd, F.col("__id").eqNullSafe(F.col("__i")) & (F.col("__h1") == F.col("__o1")) & (F.col("__h2") == F.col("__o2")), "left")
    stays = joined.where("__keep is null or __keep")
    once = stays.where("__same is null").select("__row.*")
    several = stays.where("__same is not null").withColumn("__r", F.row_number().over(Window.partitionBy("__id", *_KEYS).orderBy(F.lit(1)))).where("__r = 1").select("__row.*")
    return once.unionByName(several)
