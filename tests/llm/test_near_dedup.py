"""Near-duplicate classes against brute force over all pairs."""

import re
from collections import Counter

import numpy as np
import pytest

from lpindex.llm import near_dedup
from lpindex.llm.queries import QUERIES


def sets_of(texts):
    out = []
    for t in texts:
        w = re.findall(rb"[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", (t or "").encode().translate(bytes(c + 32 if 65 <= c < 91 else c for c in range(256))))
        out.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    return out


def brute(ids, texts):
    """The smallest id of each text's class."""
    sets, up = sets_of(texts), list(range(len(ids)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    where = {}
    for i, s in enumerate(sets):
        for x in s:
            where.setdefault(x, []).append(i)
    tried = set()
    for own in where.values():
        for a in range(len(own)):
            for b in range(a + 1, len(own)):
                if (p := (own[a], own[b])) not in tried:
                    tried.add(p)
                    x = len(sets[p[0]] & sets[p[1]])
                    if 5 * x >= 4 * (len(sets[p[0]]) + len(sets[p[1]]) - x):
                        i, j = sorted((root(p[0]), root(p[1])))
                        up[j] = i
    for i in range(len(ids)):
        for j in range(i + 1, len(ids)):
            if texts[i] is not None and texts[i] == texts[j]:
                a, b = sorted((root(i), root(j)))
                up[b] = a
    return [ids[root(i)] for i in range(len(ids))]


@pytest.mark.parametrize("sf", ["sf0.001", "sf0.01"])
def test_query_equals_brute_force(spark, sf):
    got = QUERIES["op7_minhash_near_dedup"](spark, f"/root/testdata/{sf}").toPandas().sort_values("doc_id")
    docs = spark.read.parquet(f"/root/testdata/{sf}/documents.parquet").select("doc_id", "text").toPandas().sort_values("doc_id")
    want = brute(docs.doc_id.tolist(), docs.text.tolist())
    assert got.class_id.tolist() == want
    assert got.kept.tolist() == [a == b for a, b in zip(got.doc_id, want, strict=True)]


def test_odd_rows(spark):
    long = " ".join(f"w{i}" for i in range(3000))
    near = long.replace("w1500 ", "other ")
    rows = [(1, None), (2, ""), (3, ""), (4, "a b"), (5, "a b"), (5, "a b"), (None, "A b!"), (7, long), (8, near), (None, long), (9, "x"), (10, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as class_id", "'q' as bands", "2 as __x")
    got = {(r["__id"], r["rep_id"], r["kept"]) for r in near_dedup.classes(docs).withColumn("kept", near_dedup.is_representative()).collect()}
    assert got == {(1, 1, True), (10, 10, True), (2, 2, True), (3, 2, False), (4, 4, True), (5, 4, False), (None, 4, False), (7, 7, True), (8, 7, False), (None, 7, False), (9, 9, True)}
    kept = near_dedup.keep_one(docs)
    assert kept.columns == docs.columns
    assert sorted(r.doc_id for r in kept.collect()) == [1, 2, 4, 7, 9, 10]
    assert near_dedup.keep_one(docs.limit(0)).count() == 0
    twice = spark.createDataFrame([(1, "same text here"), (1, "same text here")], "doc_id long, text string")
    assert near_dedup.keep_one(twice).count() == 1


@pytest.mark.parametrize("weighted", [False, True])
def test_sketch_estimates_probability_jaccard(weighted):
    rng = np.random.default_rng(1)
    base = np.unique(rng.integers(1, 2**63, 400).astype(np.uint64))
    a, b = base[:300], base[100:]
    wa = (1 + np.arange(len(a)) % 4).astype(float)
    wb = (1 + np.arange(len(b)) % 3).astype(float)
    m = 1024
    weights = np.concatenate([wa, wb]) if weighted else None
    held = near_dedup.prob_min_hash(np.repeat([0, 1], [len(a), len(b)]), np.concatenate([a, b]), weights, 2, m)
    va, vb = dict(zip(a.tolist(), wa if weighted else np.ones(len(a)))), dict(zip(b.tolist(), wb if weighted else np.ones(len(b))))
    both, every = va.keys() & vb.keys(), va.keys() | vb.keys()
    jp = sum(1 / sum(max(va.get(j, 0) / va[i], vb.get(j, 0) / vb[i]) for j in every) for i in both)
    assert abs((held[0] == held[1]).mean() - jp) < 0.06


def star(rng, centre, copies, name):
    """A text and copies of it with 8 words replaced: each 0.8 or more to it, less to each other."""
    out = [" ".join(centre)]
    for i in range(copies):
        words = list(centre)
        for j in rng.choice(len(centre) // 6 - 2, 8, replace=False):
            words[6 + 6 * j] = f"{name}x{i}x{j}"
        out.append(" ".join(words))
    return out


def matrix_classes(texts):
    """The number of the first text of each text's class, by all pairs."""
    sets = sets_of(texts)
    count = Counter(x for s in sets for x in s)
    at = {x: i for i, x in enumerate(x for x, n in count.items() if n > 1)}
    held = np.zeros((len(texts), len(at)), np.float32)
    for i, s in enumerate(sets):
        held[i, [at[x] for x in s if x in at]] = 1
    x = (held @ held.T).astype(np.int64)
    size = np.array([len(s) for s in sets])
    link = (5 * x >= 4 * (size[:, None] + size - x)) | np.eye(len(texts), dtype=bool)
    label = np.arange(len(texts))
    while True:
        new = np.array([label[link[i]].min() for i in range(len(texts))])
        if (new == label).all():
            return label, int(link.sum() - len(texts)) // 2
        label = new


def test_star_of_2000_copies(spark):
    texts = star(np.random.default_rng(3), [f"w{i}" for i in range(404)], 2000, "c")
    order = np.random.default_rng(4).permutation(len(texts))
    texts = [texts[i] for i in order]
    want, links = matrix_classes(texts)
    assert links >= 2000 and set(want) == {0}
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = near_dedup.classes(docs).select("__id", "rep_id").toPandas().sort_values("__id")
    assert got.rep_id.tolist() == want.tolist()


def crowd():
    """Stars round centres that share most of their text, and texts that share it too but are alone."""
    rng = np.random.default_rng(5)
    base, texts = [f"w{i}" for i in range(404)], []
    for s in range(4):
        centre = [f"s{s}w{i}" if i >= 350 else x for i, x in enumerate(base)]
        texts += star(rng, centre, 60, f"c{s}")
    texts += [" ".join(base[:330] + [f"a{a}w{i}" for i in range(100)]) for a in range(40)]
    return [texts[i] for i in rng.permutation(len(texts))]


@pytest.mark.parametrize("block", [1024, 50])
def test_crowd_of_several_classes(spark, monkeypatch, block):
    monkeypatch.setattr(near_dedup, "BLOCK", block)
    texts = crowd()
    want, _ = matrix_classes(texts)
    assert len(set(want)) > 40
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = near_dedup.classes(docs).select("__id", "rep_id").toPandas().sort_values("__id")
    assert got.rep_id.tolist() == want.tolist()


def test_last_round_alone_finds_all(spark, monkeypatch):
    """The rounds of leads save work only: without any of their links, the classes are the same."""
    links, calls = near_dedup._links, []

    def none_at_first(pairs, sets, threshold):
        calls.append(1)
        return links(pairs, sets, threshold).limit(0 if len(calls) < 3 else 1 << 30)

    monkeypatch.setattr(near_dedup, "_links", none_at_first)
    monkeypatch.setattr(near_dedup, "BLOCK", 100)
    texts = crowd()
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = near_dedup.classes(docs).select("__id", "rep_id").toPandas().sort_values("__id")
    assert got.rep_id.tolist() == matrix_classes(texts)[0].tolist()
