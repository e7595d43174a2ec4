"""WARC archives and their capture index, merged by loser trees.

Writing: every task writes one archive, a gzip member for each record, and returns one sorted run: a line
for each record with its URL key (host labels reversed, then path and query), timestamp, id and
place.  Of records with equal payloads (of ``least_bytes`` or more) the one with the largest id is a
response and the others revisit it; they are found from digests, so payloads are only shuffled
to their revisit plan and never gathered by content.  Archive names are unique to a task attempt and only those named
in the written index count, so a task that runs twice does no harm.

Merging: a bounded sample of all runs' keys, (key, time, id), gives the ranges; as keys are unique a
hot URL is cut as well.  Each range gets its slice of every run and merges them with a loser tree into one
sorted stretch; ranges in order are the global capture history.

Reading: the merged index, by archive and place, drives random access to the records.

Defined results: null payloads are empty; null URLs have the empty key and come first; ids that are
null or repeat are legal (equal ids: the first by payload); extra columns don't matter; an empty table gives an empty index.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from bisect import bisect_right
from collections.abc import Iterator
from datetime import datetime, timedelta, timezone

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lpindex.llm.common import shared_dir, skew_left_join, small_batches, table

#: Rows of a merge range, about, and the bound on the sample that ranges are chosen from.
RANGE_ROWS, SAMPLE = 200_000, 50_000
#: Bytes of an archive that are read in one go.
STRETCH = 4 << 20
_EPOCH = datetime(2020, 1, 1, tzinfo=timezone.utc)
INDEX = "url_key string, ts long, page_id long, archive string, at long, size long, record_type string"


def url_key(url: Column) -> Column:
    """Host labels from the top level down, then path and query; the scheme, port, ``www.`` and fragment don't count."""
    rest = F.regexp_replace(F.regexp_replace(F.coalesce(url, F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://", ""), r"#.*$", "")
    host = F.regexp_replace(F.lower(F.regexp_extract(rest, r"^([^/?]*)", 1)), r"^www\.|:\d+$", "")
    return F.concat(F.array_join(F.reverse(F.split(host, r"\.")), ","), F.lit(")"), F.regexp_replace(rest, r"^[^/?]*", ""))


class LoserTree:
    """Merges sorted streams: each inner node holds the loser of its match, so one path is replayed for each row."""

    def __init__(self, runs: list[Iterator[tuple]]) -> None:
        self.runs, self.k = runs, max(1, len(runs))
        self.heads = [next(r, None) for r in runs] or [None]
        self.losers = [-1] * self.k
        for i in range(self.k):
            self._play(i)

    def _before(self, a: int, b: int) -> bool:
        x, y = self.heads[a], self.heads[b]
        return x is not None and (y is None or (x, a) < (y, b))

    def _play(self, winner: int) -> None:
        node = (winner + self.k) // 2
        while node:
            other = self.losers[node]
            if other < 0:  # the first to come waits here
                self.losers[node] = winner
                return
            if self._before(other, winner):
                self.losers[node], winner = winner, other
            node //= 2
        self.losers[0] = winner

    def __iter__(self) -> Iterator[tuple]:
        while (head := self.heads[w := self.losers[0]]) is not None:
            yield head
            self.heads[w] = next(self.runs[w], None)
            self._play(w)


def _record(kind: str, page: int | None, ts: int, url: str, digest: str, size: int, body: bytes, refers: int | None, refers_url: str | None) -> bytes:
    when = (_EPOCH + timedelta(seconds=ts)).strftime("%Y-%m-%dT%H:%M:%SZ")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    block = http + (body if kind == "response" else b"")
    clean = "".join(c for c in url if c >= " ")
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{'none' if page is None else page}>", f"WARC-Date: {when}", f"WARC-Target-URI: {clean}",
        f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    if kind == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{'none' if refers is None else refers}>"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def plan(pages: DataFrame, payload: str, key: str, least_bytes: int) -> DataFrame:
    """``pages`` with its digest, and for each revisit the id of its response."""
    body = F.coalesce(F.col(payload).cast("string"), F.lit(""))
    hashed = pages.withColumn("__sha", F.unhex(F.sha1(body))).withColumn("__size", F.octet_length(body).cast("long"))
    groups = hashed.where(F.col("__size") >= least_bytes).groupBy("__sha").agg(F.max(key).alias("__best"), F.count(F.lit(1)).alias("__times")).where("__times > 1").drop("__times")
    # Only ids and digests decide; rows of hot payloads and of payloads that occur once aren't shuffled.
    return skew_left_join(hashed, table(groups), ["__sha"])


def write(pages: DataFrame, url: str = "url", payload: str = "html", key: str = "page_id", least_bytes: int = 0) -> tuple[str, DataFrame]:
    """Writes the archives; returns their folder and the runs: (run, seq) and the columns of INDEX, a sorted run for each archive."""
    spark = pages.sparkSession
    small_batches(spark)
    folder = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    source = pages.select(F.col(key).cast("long").alias("page_id"), F.col(url).alias("url"), F.col(payload).alias("html"))
    planned = plan(source, "html", "page_id", least_bytes)
    # Captures have no time in the table: a second for each id.
    sent = planned.select("page_id", "url", url_key(F.col("url")).alias("url_key"), F.coalesce("page_id", F.lit(0)).alias("ts"), "html", F.col("__best").alias("best"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, at, lines, out, done = f"{uuid.uuid4().hex}.warc.gz", 0, [], None, set()
        for batch in batches:
            if out is None and batch.num_rows:
                files, root = pafs.FileSystem.from_uri(folder)
                files.create_dir(root, recursive=True)
                out = files.open_output_stream(f"{root}/{name}", compression=None)
            for page, link, k, ts, html, best in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                body = (html or "").encode()
                digest = base64.b32encode(hashlib.sha1(body).digest()).decode()
                kind = "revisit" if best is not None and page != best else "response"
                pack = zlib.compressobj(1, zlib.DEFLATED, 31)
                data = pack.compress(_record(kind, page, ts, link or "", digest, len(body), body, best, None)) + pack.flush()
                out.write(data)
                lines.append((k, ts, -1 if page is None else page, at, len(data), kind))
                at += len(data)
        if out is not None:
            out.close()
            lines.sort()
            cols = list(zip(*lines, strict=True))
            for lo in range(0, len(lines), 50_000):
                part = [c[lo : lo + 50_000] for c in cols]
                n = len(part[0])
                yield pa.RecordBatch.from_arrays(
                    [pa.array([name] * n), pa.array(range(lo, lo + n), pa.int64()), pa.array(part[0], pa.string()), pa.array(part[1], pa.int64()), pa.array(part[2], pa.int64()), pa.array([name] * n), pa.array(part[3], pa.int64()), pa.array(part[4], pa.int64()), pa.array(part[5], pa.string())],
                    names=["run", "seq", "url_key", "ts", "page_id", "archive", "at", "size", "record_type"],
                )

    return folder, table(sent.mapInArrow(run, f"run string, seq long, {INDEX}"))


def merge(runs: DataFrame, range_rows: int = RANGE_ROWS, sample: int = SAMPLE) -> DataFrame:
    """The runs as one history: the columns of INDEX, the range and the place in it; both in order of (url_key, ts, page_id)."""
    total = runs.count()
    wanted = max(1, -(-total // range_rows))
    # Every so many rows of each run: a sample of at most about ``sample`` keys in all.
    step = max(1, -(-total // min(sample, max(1000, 50 * wanted))))
    picked = sorted(tuple(r) for r in runs.where(F.pmod(F.xxhash64("run", "seq"), F.lit(step)) == 0).select("url_key", "ts", "page_id", "archive", "at").collect())
    cuts = [picked[len(picked) * i // wanted] for i in range(1, wanted)] if picked else []
    cuts = sorted(set(cuts))
    shipped = runs.sparkSession.sparkContext.broadcast(cuts)
    names = [f.split()[0] for f in INDEX.split(", ")]

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = zip(*(batch.column(batch.schema.names.index(c)).to_pylist() for c in ("url_key", "ts", "page_id", "archive", "at")), strict=True)
            ranges = pa.array([bisect_right(shipped.value, k) for k in keys], pa.int32())
            yield pa.RecordBatch.from_arrays([ranges, *batch.columns], names=["part", *batch.schema.names])

    def fold(slices: pa.Table) -> pa.Table:
        part = slices.column("part")[0].as_py()
        ordered = slices.sort_by([("run", "ascending"), ("seq", "ascending")])
        owner = ordered.column("run").to_pylist()
        rows = list(zip(*(ordered.column(c).to_pylist() for c in names), strict=True))
        starts = [i for i in range(len(owner)) if not i or owner[i] != owner[i - 1]] + [len(owner)]
        merged = list(LoserTree([iter(rows[a:b]) for a, b in zip(starts, starts[1:], strict=False)]))
        cols = dict(zip(names, zip(*merged, strict=True), strict=True))
        return pa.table({"part": pa.array([part] * len(merged), pa.int32()), "place": pa.array(range(len(merged)), pa.int64()), **{c: pa.array(cols[c], ordered.schema.field(c).type) for c in names}})

    dealt = runs.mapInArrow(deal, f"part int, run string, seq long, {INDEX}")
    return dealt.groupBy("part").applyInArrow(fold, f"part int, place long, {INDEX}")


def read(index: DataFrame, folder: str) -> DataFrame:
    """The records that ``index`` lists, read from the archives: id, URL, type, digest and size of the full payload, revisited id, payload (null for revisits)."""

    def parse(raw: bytes) -> tuple:
        head, _, rest = zlib.decompress(raw, 31).partition(b"\r\n\r\n")
        fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
        block = rest[: int(fields["Content-Length"])]
        http, _, body = block.partition(b"\r\n\r\n")
        size = int(http.rpartition(b"Content-Length: ")[2])
        number = lambda k: None if (v := fields.get(k, "<urn:page:none>")[10:-1]) == "none" else int(v)
        digest = fields["WARC-Payload-Digest"][5:]
        if fields["WARC-Type"] == "response" and (len(body) != size or base64.b32encode(hashlib.sha1(body).digest()).decode() != digest):
            raise ValueError(f"record {fields['WARC-Record-ID']} is damaged")
        return number("WARC-Record-ID"), fields["WARC-Target-URI"], fields["WARC-Type"], digest, size, number("WARC-Refers-To"), body.decode() if fields["WARC-Type"] == "response" else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, root = pafs.FileSystem.from_uri(folder)
        now, source = None, None
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                rows = []
                for name, at, size in zip(*(batch.slice(lo, 256).column(i).to_pylist() for i in range(3)), strict=True):
                    if name != now:
                        if source is not None:
                            source.close()
                        now, source = name, files.open_input_file(f"{root}/{name}")
                    source.seek(at)
                    rows.append(parse(source.read(size)))
                cols = list(zip(*rows, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string()), strict=True)], names=["page_id", "url", "record_type", "payload_digest", "payload_bytes", "refers_to", "payload"])

    places = table(index.select("archive", "at", "size"))
    # Stretches of an archive, read in order; as many tasks as there are stretches, whatever the index itself weighs.
    total = places.agg(F.coalesce(F.sum("size"), F.lit(0)).alias("s")).first()["s"]
    tasks = max(1, -(-total // STRETCH))
    dealt = places.repartition(tasks, "archive", F.floor(F.col("at") / STRETCH)).sortWithinPartitions("archive", "at")
    return dealt.mapInArrow(run, "page_id long, url string, record_type string, payload_digest string, payload_bytes long, refers_to long, payload string")
