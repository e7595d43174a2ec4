"""Benchmark decontamination: a broadcast set of normalised test windows, scanned over all token windows.

Words are runs of digits, letters and non-ASCII characters after A-Z are lower-cased.  An item's
windows are its runs of ``window`` words; an item with fewer words (not none) is one window.
Each text is hashed window by window with numpy; windows whose hash is in the set are verified by
their words, so results are exact.  The map needs no shuffle and no row leaves its partition.

The benchmark is shipped in blocks of at most ``block_bytes`` of text; a larger one is handled in
several passes over the documents that add to the same columns, so the broadcast never outgrows its bound.

Defined results: null and empty texts have no words (0, 0, no items, not contaminated); null items
and items without words never occur; an item id that is null marks hits but isn't listed; equal
rows get equal results; input columns named like a result are replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lpindex.llm import bytehash as H
from lpindex.llm.common import clear, map_texts, packed

SPANS = T.ArrayType(T.StructType([T.StructField("first", T.IntegerType()), T.StructField("last", T.IntegerType())]))
RESULTS = ("n_words", "n_hit", "n_items", "items", "word_spans", "byte_spans")


def normal_words(text: bytes) -> list[bytes]:
    data = np.frombuffer(text, np.uint8)
    s, e, _ = H.words(data, np.array([0, len(data)]))
    low = H.LOWER[data].tobytes()
    return [low[a:b] for a, b in zip(s.tolist(), e.tolist(), strict=True)]


class WindowSet:
    """The windows of one block of benchmark items, by length, hash and words."""

    def __init__(self, items: list[tuple[str | None, str | None]], window: int) -> None:
        self.owners: dict[bytes, set[str]] = {}
        by_length: dict[int, set[int]] = {}
        for item, text in items:
            words = normal_words((text or "").encode())
            k = min(window, len(words))
            for i in range(len(words) - k + 1 if k else 0):
                self.owners.setdefault(b" ".join(words[i : i + k]), set()).update([] if item is None else [item])
            if k:
                one = H.hashes_of(b" ".join(words))
                by_length.setdefault(k, set()).update(H.windows(one, np.zeros(len(one), int), k)[1].tolist())
        self.tables = []
        for k, values in sorted(by_length.items()):
            table = np.array(sorted(values), np.uint64)
            seen = np.zeros(1 << 20, bool)
            seen[table >> np.uint64(44)] = True
            self.tables.append((k, table, seen))

    def find(self, data: np.ndarray, offsets: np.ndarray):
        """Word starts, ends, owners and the verified hits (text, first word, words, items)."""
        s, e, owner = H.words(data, offsets)
        hashes = H.word_hashes(data, s, e) if len(s) else np.zeros(0, np.uint64)
        low, hits = None, []
        for k, table, seen in self.tables:
            at, h = H.windows(hashes, owner, k)
            some = np.flatnonzero(seen[h >> np.uint64(44)])
            if not len(some):
                continue
            place = np.minimum(np.searchsorted(table, h[some]), len(table) - 1)
            for i in at[some[table[place] == h[some]]].tolist():
                low = H.LOWER[data].tobytes() if low is None else low
                key = b" ".join([low[s[j] : e[j]] for j in range(i, i + k)])
                if (items := self.owners.get(key)) is not None:
                    hits.append((int(owner[i]), i, k, items))
        return s, e, owner, hits


def _blocks(benchmark: DataFrame, item_id: str, text: str, block_bytes: int):
    """The items in blocks of bounded text, streamed through the driver one partition at a time."""
    block, size = [], 0
    rows = benchmark.select(F.col(item_id).cast("string").alias("i"), F.col(text).alias("t")).where("t is not null").distinct()
    for row in rows.toLocalIterator():
        n = len(row.t.encode())
        if block and size + n > block_bytes:
            yield block
            block, size = [], 0
        block.append((row.i, row.t))
        size += n
    yield block


def scan(docs: DataFrame, benchmark: DataFrame, text: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = 13, block_bytes: int = 8 << 20, keep: list[str] | None = None) -> DataFrame:
    """``docs`` with n_words, n_hit, n_items, items (sorted), word_spans and byte_spans (hit runs)."""
    source = docs.withColumn("__body", F.col(text))
    source = clear(source, *RESULTS)
    columns = [c for c in source.columns if c != "__body" and (keep is None or c in keep)]
    fields = [T.StructField("n_words", T.LongType()), T.StructField("__hits", SPANS), T.StructField("__bytes", SPANS), T.StructField("__items", T.ArrayType(T.StringType()))]
    spark, out, passes = docs.sparkSession, source, 0
    blocks = _blocks(benchmark, item_id, item_text, block_bytes)
    block = next(blocks)
    while block is not None:
        later = next(blocks, None)
        body = ["__body"] if later is not None else []
        shipped = spark.sparkContext.broadcast(WindowSet(block, window))

        def work(data, offsets, shipped=shipped):
            n = len(offsets) - 1
            s, e, owner, hits = shipped.value.find(data, offsets)
            first = np.searchsorted(owner, np.arange(n))
            runs, items = {}, {}
            for d, i, k, ids in sorted(hits, key=lambda x: x[:3]):
                own = runs.setdefault(d, [])
                if own and i <= own[-1][1]:
                    own[-1][1] = max(own[-1][1], i + k)
                else:
                    own.append([i, i + k])
                items.setdefault(d, set()).update(ids)
            empty: list = []
            near = lambda d, put: [put(a, b) for a, b in runs.get(d, empty)]
            return {
                "n_words": np.bincount(owner, minlength=n),
                "__hits": pa.array([near(d, lambda a, b, f=first[d]: {"first": int(a - f), "last": int(b - f)}) for d in range(n)], _arrow_spans()),
                "__bytes": pa.array([near(d, lambda a, b, o=offsets[d]: {"first": int(s[a] - o), "last": int(e[b - 1] - o)}) for d in range(n)], _arrow_spans()),
                "__items": [sorted(items.get(d, empty)) for d in range(n)],
            }

        old = [c for c in out.columns if c.startswith("__old")]
        out = map_texts(out, "__body", fields, work, [*columns, *body, *old])
        if passes:
            join = lambda c: F.concat(F.col(f"__old{c}"), F.col(c)).alias(f"__old{c}")
            out = out.select(*columns, *body, "n_words", *[join(c) for c in ("__hits", "__bytes", "__items")])
        else:
            out = out.select(*columns, *body, "n_words", *[F.col(c).alias(f"__old{c}") for c in ("__hits", "__bytes", "__items")])
        passes, block = passes + 1, later
    merged = lambda c: F.col(f"__old{c}") if passes == 1 else _merge(F.col(f"__old{c}"))
    out = out.select(*columns, "n_words", merged("__hits").alias("word_spans"), merged("__bytes").alias("byte_spans"), F.array_sort(F.array_distinct("__old__items")).alias("items"))
    covered = F.aggregate("word_spans", F.lit(0).cast("long"), lambda acc, x: acc + (x["last"] - x["first"]).cast("long"))
    return out.select("*", covered.alias("n_hit"), F.size("items").cast("long").alias("n_items"))


def _arrow_spans():
    return pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32())]))


def _merge(runs):
    """Overlapping runs of several passes joined."""
    zero = F.array().cast(SPANS)
    put = lambda acc, x: F.when((F.size(acc) > 0) & (x["first"] <= F.element_at(acc, -1)["last"]), F.concat(F.slice(acc, 1, F.size(acc) - 1), F.array(F.struct(F.element_at(acc, -1)["first"].alias("first"), F.greatest(F.element_at(acc, -1)["last"], x["last"]).alias("last"))))).otherwise(F.concat(acc, F.array(x)))
    return F.aggregate(F.array_sort(runs), zero, put)


def contaminated():
    """True where a twentieth of the words, and one at least, is hit."""
    return (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))


def drop_documents(docs: DataFrame, benchmark: DataFrame, text: str = "text", **options) -> DataFrame:
    """The documents that aren't contaminated, with all their own columns, whatever these are called."""
    out = scan(packed(docs, text), benchmark, text="__text", keep=["__row"], **options)
    return out.where(~contaminated()).select("__row.*")


def remove_spans(docs: DataFrame, benchmark: DataFrame, text: str = "text", **options) -> DataFrame:
    """All documents; hit words and what lies between them are cut out of ``text``."""
    out = scan(docs, benchmark, text=text, **options)
    raw = F.col(text).cast("binary")
    cut = F.aggregate(
        "byte_spans",
        F.struct(F.lit(0).alias("at"), F.unhex(F.lit("")).alias("kept")),
        lambda acc, x: F.struct(x["last"].alias("at"), F.concat(acc["kept"], F.substring(raw, acc["at"] + 1, x["first"] - acc["at"])).alias("kept")),
        lambda acc: F.concat(acc["kept"], F.substring(raw, acc["at"] + 1, F.length(raw))),
    )
    fixed = F.when(F.size("byte_spans") > 0, F.decode(cut, "UTF-8")).otherwise(F.col(text))
    return out.withColumn(text, fixed).drop(*RESULTS)
