"""WARC round trips, the loser tree and the order of the merged history."""

import gzip
import random
from pathlib import Path

from lpindex.llm import warc


def test_loser_tree_merges_runs():
    rng = random.Random(3)
    for k in range(9):
        runs = [sorted((rng.randrange(6), rng.randrange(9)) for _ in range(rng.randrange(12))) for _ in range(k)]
        assert list(warc.LoserTree([iter(r) for r in runs])) == sorted(x for r in runs for x in r)


def test_archives_and_history(spark):
    rows = [(i, f"https://www.host{i % 3}.example.org/p{i % 5}?q#x", "same" * 50 if i % 4 else f"page {i} é") for i in range(60)]
    rows += [(60, None, None), (61, "no scheme", ""), (None, "http://a/", "x"), (62, "http://b:80/", "x\r\n\r\ny ")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as ts", "'q' as archive").repartition(5)
    folder, runs = warc.write(pages)
    merged = warc.merge(runs, range_rows=7)
    got = [(r.url_key, r.ts, r.page_id) for r in merged.orderBy("part", "place").collect()]
    assert got == sorted(got) and len(got) == len(rows)
    assert merged.select("part").distinct().count() > 4
    assert ("org,example,host1)/p2?q", 7, 7) in got and (")", 60, 60) in got
    back = {r.page_id: r for r in warc.read(merged, folder).collect()}
    last = {}
    for i, _, html in rows:
        last[html or ""] = max(last.get(html or "", -1), -1 if i is None else i)
    for i, _, html in rows:
        body, r = html or "", back[i]
        first = last[body] in (i, -1)
        assert (r.record_type, r.refers_to, r.payload) == (("response", None, body) if first else ("revisit", last[body], None)), (i, r)
        assert r.payload_bytes == len(body.encode())
    # Any reader of gzip sees whole WARC records.
    for p in Path(folder.removeprefix("file://")).glob("*.gz"):
        assert gzip.open(p).read().startswith(b"WARC/1.1\r\n")


def test_least_bytes_and_empty(spark):
    pages = spark.createDataFrame([(1, "u", "ab"), (2, "u", "ab"), (3, "u", "abcdef"), (4, "u", "abcdef")], "page_id long, url string, html string")
    folder, runs = warc.write(pages, least_bytes=3)
    assert {(r.page_id, r.record_type) for r in warc.read(warc.merge(runs), folder).collect()} == {(1, "response"), (2, "response"), (3, "revisit"), (4, "response")}
    folder, runs = warc.write(pages.limit(0))
    assert warc.read(warc.merge(runs), folder).count() == 0
