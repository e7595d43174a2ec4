"""The merge of Burrows-Wheeler transforms and the removal against brute force."""

import hashlib
import random
from collections import Counter

import pytest

from lpindex.llm import repeats
from lpindex.llm.bwt_merge import Shard, merge, repeated


def test_merged_intervals():
    rng = random.Random(1)
    for _ in range(300):
        depth = rng.choice([1, 2, 3, 5, 8, 20])
        strings = [bytes(rng.choice(b"\x00ab\xff"[: rng.choice([1, 2, 4])]) for _ in range(rng.randrange(0, 60))) for _ in range(rng.randrange(0, 9))]
        c = Counter(s[i : i + depth] for s in strings for i in range(len(s) - depth + 1))
        want = [[i for i in range(len(s) - depth + 1) if c[s[i : i + depth]] > 1] for s in strings]
        assert [x.tolist() for x in repeated(strings, depth, rng.randrange(1, 5))] == want


def test_blocks_come_in_order():
    a, b = [b"banana", b"bandana"], [b"ananas"]
    shards = [Shard(a, 3), Shard(b, 3)]
    number, at, block = merge(shards, 3)
    text = [b"banana\0bandana\0", b"ananas\0"]
    found = [text[n][p : p + 3] for n, p in zip(number, at, strict=True)]
    assert found == sorted(found) and Counter(found) == {b"ana": 5, b"ban": 2, b"nan": 2}
    assert len(set(block.tolist())) == 3


def brute(texts, width):
    raw = [(t or "").encode() for t in texts]
    c = Counter(s[i : i + width] for s in raw for i in range(len(s) - width + 1))
    out = []
    for s in raw:
        gone = bytearray(len(s))
        for i in range(len(s) - width + 1):
            if c[s[i : i + width]] > 1:
                gone[i : i + width] = b"\1" * width
        kept = bytes(x for x, g in zip(s, gone, strict=True) if not g)
        out.append((len(s), sum(gone), sum(1 for i, g in enumerate(gone) if g and not (i and gone[i - 1])), hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("crowd", [1000, 3])
def test_odd_documents(spark, crowd):
    rng = random.Random(5)
    word = lambda n: "".join(rng.choice("abcdé ") for _ in range(n))
    shared, long = word(450), word(3000)
    texts = [None, "", "x", long, long, long[:1500] + "!" + long[1500:], "ab" * 400, "z" * 199, "z" * 200, "y" * 201]
    texts += [word(rng.randrange(300)) + shared + word(rng.randrange(300)) for _ in range(12)] + [word(500) for _ in range(4)]
    rows = [(i if i % 5 else None if i == 5 else i, t) for i, t in enumerate(texts)] + [(3, long)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as lo", "2 as anchor", "'q' as kept")
    got = sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.remove(docs, crowd=crowd, bucket_bytes=4000).collect())
    want = sorted((str(i), *b) for (i, _), b in zip(rows, brute([t for _, t in rows], 200), strict=True))
    assert got == want
    assert repeats.remove(docs.limit(0)).count() == 0
