"""Exact repeated-substring removal: every byte that a ``width``-byte string covers which also starts elsewhere.

What has to be compared is first narrowed down, without losing anything: in every string of ``width``
bytes the smallest hash of its 40-byte grams is its anchor, so equal strings have equal anchors at the
same place.  Neighbouring starts with one anchor form a run.  Runs whose anchor occurs once in the corpus
are done; equal runs are collapsed to one with a multiplicity, by two 64-bit hashes (of the anchor and of all
bytes): a run that occurs several times is repeated as a whole, which these hashes decide, not the merge.

The distinct runs that share an anchor with others are dealt by anchor to buckets of bounded size.  In each, shards of runs get their Burrows-Wheeler
transforms, these are merged by interleave refinement (``bwt_merge``), and the blocks that still have several suffixes at
depth ``width`` are the repeated intervals.  They go back to the runs and to the documents.

The runs of an anchor with more than ``crowd`` distinct ones (the edge of a passage that a great many documents share)
are cut into parts of 32 starts, then 8, then 1, as long as a crowd remains: a part's anchor is the hash of all that its
strings have in common, so runs that only agree elsewhere part ways before their bytes are moved.

Defined results: null texts are empty; documents with less than ``width`` bytes lose nothing; equal rows are copies of
each other, so both lose what they share; ids may be null or repeat.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lpindex.llm import bytehash as H
from lpindex.llm.bwt_merge import repeated
from lpindex.llm.common import forget, slices, small_batches, table

GRAM = 40
_DOC = ["__id", "__h1", "__h2"]
_PLACE = np.uint64((1 << 24) - 1)
_PIECE = 1 << 22
_RUN = T.ArrayType(T.StructType([T.StructField("first", T.IntegerType()), T.StructField("last", T.IntegerType())]))


def _least(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` neighbours."""
    n = len(values) - width + 1
    size = -(-len(values) // width) * width
    padded = np.full(size, np.iinfo(np.uint64).max, np.uint64)
    padded[: len(values)] = values
    grid = padded.reshape(-1, width)
    left = np.minimum.accumulate(grid, axis=1).reshape(-1)
    right = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(right[:n], left[width - 1 : width - 1 + n])


def runs_of(data: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, ...]:
    """Of all texts: owner, first start, starts, the anchor's distance from the first, anchor hash and content hash of each run."""
    found: list[tuple] = []
    sizes = np.diff(offsets)
    # Pieces of long texts overlap, so that every start has its bytes; a run may be cut there.
    tasks = [(0, len(data))] if len(data) <= _PIECE else [(int(o + s), int(min(o + n, o + s + _PIECE + width - 1))) for o, n in zip(offsets, sizes, strict=False) for s in range(0, max(int(n) - width + 1, 0), _PIECE)]
    for a, b in tasks:
        if b - a < width:
            continue
        part = data[a:b]
        ends = np.minimum(offsets[1:], b) - a
        begins = np.maximum(offsets[:-1], a) - a
        some = ends > begins
        sums = H.prefix(part)
        at = np.arange(b - a - GRAM + 1)
        gram = H.spans(sums, at, at + GRAM)
        lead = _least((gram & ~_PLACE) | at.astype(np.uint64), width - GRAM + 1) & _PLACE
        step = np.zeros(b - a + 1, np.int32)
        np.add.at(step, begins[some], 1)
        np.add.at(step, np.maximum(begins[some], ends[some] - width + 1), -1)
        starts = np.flatnonzero(np.cumsum(step)[: len(lead)] > 0)
        if not len(starts):
            continue
        anchor = lead[starts].astype(np.int64)
        new = np.ones(len(starts), bool)
        new[1:] = (anchor[1:] != anchor[:-1]) | (starts[1:] != starts[:-1] + 1)
        head = np.flatnonzero(new)
        count = np.diff(np.append(head, len(starts)))
        lo = starts[head]
        owner = np.searchsorted(offsets, lo + a, "right") - 1
        found.append((owner, lo + a - offsets[owner], count, anchor[head] - lo, gram[anchor[head]], H.spans(sums, lo, lo + count - 1 + width)))
    if not found:
        return tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.int64, np.uint64, np.uint64))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def _bodies(docs: DataFrame, text: str, key: str) -> DataFrame:
    small_batches(docs.sparkSession)
    body = F.coalesce(F.col(text), F.lit(""))
    return docs.select(F.col(key).alias("__id"), F.xxhash64(body).alias("__h1"), F.xxhash64(F.lit(99), body).alias("__h2"), body.alias("__t"))


_RUN_COLUMNS = ["lo", "n", "off", "anchor", "content"]


def _run_schema(body: DataFrame) -> T.StructType:
    kinds = [T.IntegerType(), T.IntegerType(), T.IntegerType(), T.LongType(), T.LongType()]
    return T.StructType([*body.select(*_DOC).schema.fields, *[T.StructField(c, t) for c, t in zip(_RUN_COLUMNS, kinds, strict=True)]])


def _run_batch(doc: pa.RecordBatch, lo, n, off, anchor, content) -> pa.RecordBatch:
    more = [*[pa.array(x.astype(np.int32)) for x in (lo, n, off)], *[pa.array(x.view(np.int64)) for x in (anchor, content)]]
    return pa.RecordBatch.from_arrays([*doc.columns, *more], names=[*_DOC, *_RUN_COLUMNS])


def run_table(body: DataFrame, width: int) -> DataFrame:
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, data, offsets in slices(batch.column(3)):
                owner, *run = runs_of(data, offsets, width)
                yield _run_batch(batch.select(_DOC).slice(lo, hi - lo).take(pa.array(owner)), *run)

    return body.mapInArrow(cut, _run_schema(body))


def _with_texts(body: DataFrame, places: DataFrame) -> DataFrame:
    """The texts of the documents of ``places`` (one row a run), each with its runs."""
    runs = places.groupBy(*_DOC).agg(F.collect_list(F.struct(*[c for c in places.columns if c not in _DOC])).alias("runs"))
    spot = F.pmod(F.col("__h1"), F.lit(1 << 18))
    near = body.join(F.broadcast(runs.select(spot.alias("__spot")).distinct()), spot == F.col("__spot"), "left_semi")
    same = near["__id"].eqNullSafe(runs["__id"]) & (near["__h1"] == runs["__h1"]) & (near["__h2"] == runs["__h2"])
    # Of equal rows one is enough, and each gives the same.
    return near.join(runs, same).select(*[near[c].alias(c) for c in _DOC], near["__t"].alias("__t"), "runs")


_CUT = "anchor long, content long, times long, piece binary"


def _pieces(texts: DataFrame, width: int) -> DataFrame:
    """The bytes of the runs."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for text, runs in zip(batch.column(3), batch.column(4), strict=True):
                raw, rows = text.as_py().encode(), runs.as_py()
                yield pa.RecordBatch.from_arrays(
                    [*[pa.array([r[c] for r in rows], pa.int64()) for c in ("anchor", "content", "times")], pa.array([raw[r["lo"] : r["lo"] + r["n"] - 1 + width] for r in rows], pa.binary())],
                    names=["anchor", "content", "times", "piece"],
                )

    return texts.mapInArrow(cut, _CUT).dropDuplicates(["anchor", "content"])


def _split(texts: DataFrame, width: int, part: int) -> DataFrame:
    """The runs cut into parts of ``part`` starts, counted from the anchor; a part's own anchor is what all its strings have in common."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, (text, runs) in enumerate(zip(batch.column(3), batch.column(4), strict=True)):
                rows = runs.as_py()
                sums = H.prefix(np.frombuffer(text.as_py().encode(), np.uint8))
                lo, n, off, anchor = (np.array([r[c] for r in rows], np.int64) for c in ("lo", "n", "off", "anchor"))
                # Cells of starts by their distance from the anchor, from the nearest to the farthest.
                near, far = (off - n + 1) // part, off // part
                which = np.repeat(np.arange(len(rows)), far - near + 1)
                cell = np.arange(len(which)) - np.repeat(np.cumsum(far - near + 1) - (far - near + 1), far - near + 1) + near[which]
                at = lo[which] + off[which]
                first = np.maximum(lo[which], at - cell * part - part + 1)
                last = np.minimum(lo[which] + n[which] - 1, at - cell * part)
                common = H.spans(sums, at - cell * part, at - cell * part - part + 1 + width)
                own = H.mix(common ^ H.mix(anchor[which].view(np.uint64) + np.uint64(part) * cell.astype(np.uint64)))
                doc = batch.select(_DOC).take(pa.array(np.full(len(which), i)))
                yield _run_batch(doc, first, last - first + 1, at - first, own, H.spans(sums, first, last + width))

    return texts.mapInArrow(cut, _run_schema(texts))


def _verdicts(pieces: DataFrame, width: int, total: int, bucket_bytes: int) -> DataFrame:
    """(anchor, content, spans): the repeated starts of each distinct run, as ranges counted from the run's first."""
    buckets = max(1, -(-total // bucket_bytes))

    def decide(group: pa.Table) -> pa.Table:
        # Neighbours are alike: dealt to different shards, they agree with few strings of their own.
        group = group.sort_by([("anchor", "ascending"), ("content", "ascending")])
        strings = group.column("piece").to_pylist()
        times = group.column("times").to_pylist()
        spans = []
        for s, m, at in zip(strings, times, repeated(strings, width), strict=True):
            if m > 1:  # the run as a whole occurs again
                spans.append([{"first": 0, "last": len(s) - width}])
                continue
            cut = np.flatnonzero(np.diff(at) > 1) + 1
            spans.append([{"first": int(x[0]), "last": int(x[-1])} for x in np.split(at, cut)] if len(at) else [])
        out = pa.table({"anchor": group.column("anchor"), "content": group.column("content"), "spans": pa.array(spans, pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32())])))})
        return out.filter(pc.greater(pc.list_value_length(out.column("spans")), 0))

    dealt = pieces.withColumn("bucket", F.pmod("anchor", F.lit(buckets)))
    schema = T.StructType([T.StructField("anchor", T.LongType()), T.StructField("content", T.LongType()), T.StructField("spans", _RUN)])
    return dealt.groupBy("bucket").applyInArrow(decide, schema)


def _repeated_anchors(runs: DataFrame) -> DataFrame:
    """The rows of ``runs``, a table, whose anchor comes again.  The table of all runs is the largest there is: it goes."""
    again = table(runs.groupBy("anchor").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("anchor"))
    kept = table(runs.join(again, "anchor"))
    forget(runs)
    forget(again)
    return kept


def spans_of(docs: DataFrame, text: str = "text", key: str = "doc_id", width: int = 200, crowd: int = 1000, bucket_bytes: int = 1 << 18) -> DataFrame:
    """(__id, __h1, __h2, starts): for each document with repeated strings, ranges of their starts in any order."""
    if width < 2 * GRAM:
        raise ValueError(f"width must be {2 * GRAM} or more")
    body = _bodies(docs, text, key)
    rows = _repeated_anchors(table(run_table(body, width)))
    shared, alone, contested = [], [], []
    whole = F.array(F.struct(F.lit(0).alias("first"), (F.col("only.n") - 1).alias("last")))
    for part in (32, 8, 1, 0):
        shared.append(rows.select(*_DOC, "lo", "anchor", "content"))
        distinct = table(rows.groupBy("anchor", "content").agg(F.count(F.lit(1)).alias("times"), *[F.first(c).alias(c) for c in (*_DOC, "lo", "n")]))
        # One row an anchor: of how many distinct runs, and the run itself if it is the only one.
        held = table(distinct.groupBy("anchor").agg(F.count(F.lit(1)).alias("runs"), F.first(F.struct("content", "n")).alias("only")))
        # Equal runs that are all there is of their anchor have nothing else to be compared with.
        alone.append(held.where("runs = 1").select("anchor", F.col("only.content").alias("content"), whole.alias("spans")))
        most = crowd if part else 1 << 62  # single starts with one anchor are equal
        contested.append(distinct.join(held.where((F.col("runs") > 1) & (F.col("runs") <= most)).select("anchor"), "anchor"))
        crowded = table(held.where(F.col("runs") > most).select("anchor"))
        if crowded.isEmpty():
            break
        # The rows of crowds stay in ``shared``: their runs are never decided as a whole, so they meet nothing there.
        rows = _repeated_anchors(table(_split(_with_texts(body, rows.join(crowded, "anchor", "left_semi")), width, part)))
    union = lambda parts: reduce(DataFrame.unionByName, parts)
    rivals = table(union([c.select(*_DOC, "lo", "n", "anchor", "content", "times") for c in contested]))
    total = rivals.agg(F.coalesce(F.sum(F.col("n") + width - 1), F.lit(0)).alias("s")).first()["s"]
    decided = _verdicts(_pieces(_with_texts(body, rivals), width), width, total, bucket_bytes)
    found = table(decided.unionByName(union(alone)))
    shared = union(shared)
    hits = shared.join(found, ["anchor", "content"])
    moved = F.transform("spans", lambda x: F.struct((x["first"] + F.col("lo")).alias("first"), (x["last"] + F.col("lo")).alias("last")))
    return hits.groupBy(*_DOC).agg(F.flatten(F.collect_list(moved)).alias("starts"))


def remove(docs: DataFrame, text: str = "text", key: str = "doc_id", width: int = 200, with_text: bool = True, **options) -> DataFrame:
    """A row for each document: its id as ``key``, n_bytes, n_removed, n_spans, kept_sha256, and what is left as ``kept`` (bytes)."""
    spans = spans_of(docs, text, key, width, **options)
    body = _bodies(docs, text, key)
    found = spans.select(F.col("__id").alias("__i"), F.col("__h1").alias("__a"), F.col("__h2").alias("__b"), "starts")
    joined = body.join(found, body["__id"].eqNullSafe(found["__i"]) & (body["__h1"] == found["__a"]) & (body["__h2"] == found["__b"]), "left").select("__id", "starts", "__t")
    names = ["n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept"] if with_text else [])]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 1024):
                part = batch.slice(lo, 1024)
                rows = []
                for starts, text_ in zip(part.column(1), part.column(2), strict=True):
                    raw = text_.as_py().encode()
                    kept, at, gone, n = [], 0, 0, 0
                    for x in sorted(starts.as_py() or (), key=lambda x: (x["first"], x["last"])):
                        a, b = max(x["first"], at), x["last"] + width
                        if b <= at:
                            continue
                        if x["first"] > at or not n:
                            n += 1
                        kept.append(raw[at:a])
                        gone, at = gone + b - a, b
                    kept = b"".join([*kept, raw[at:]])
                    rows.append((len(raw), gone, n, hashlib.sha256(kept).hexdigest(), *([kept] if with_text else [])))
                cols = list(zip(*rows, strict=True))
                kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
                yield pa.RecordBatch.from_arrays([part.column(0), *[pa.array(c, t) for c, t in zip(cols, kinds, strict=False)]], names=[key, *names])

    kinds = [T.LongType(), T.LongType(), T.LongType(), T.StringType(), T.BinaryType()]
    id_field = body.schema["__id"]
    schema = T.StructType([T.StructField(key, id_field.dataType), *[T.StructField(c, t) for c, t in zip(names, kinds, strict=False)]])
    return joined.mapInArrow(cut, schema)
