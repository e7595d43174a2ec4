"""Worked examples, and properties on random rooted graphs against brute force."""

import random

import pytest

from lpindex.functions import paths as fp
from lpindex.operators import baselines, index, maintain, mine
from lpindex.plans import evaluate, planner
from lpindex.sources.graph import from_rows

SAMPLE = [
    (0, "db", 1), (1, "actor", 2), (2, "name", 3), (1, "actor", 4), (4, "name", 5), (4, "@movie", 6), (6, "movie", 8), (1, "director", 7), (7, "name", 11), (7, "movie", 8),
    (8, "title", 10), (8, "@actor", 9), (9, "actor", 4), (1, "director", 12), (12, "name", 13), (1, "movie", 14), (14, "title", 17), (14, "@director", 15), (15, "director", 12),
    (14, "@actor", 16), (16, "actor", 2),
]
EXTRA = [("director", "movie"), ("@movie", "movie"), ("actor", "name")]


def closed(extra, labels):
    return {(x,) for x in labels} | {q for p in extra for q in fp.subpaths(p)}


def extents(built):
    out = {}
    for r in built.extents.collect():
        out.setdefault(built.automaton.paths[r.class_id], set()).add((r.src, r.dst))
    return out


def summary(built):
    p = built.automaton.paths
    return {(p[f], x, p[t]) for f, x, t, _ in built.summary_rows()}


@pytest.fixture(scope="module")
def sample(spark):
    return from_rows(spark, SAMPLE, [(3, "kim"), (5, "lee"), (11, "kim"), (13, "ana")])


@pytest.fixture(scope="module")
def built(sample):
    return index.build(sample, closed(EXTRA, sample.labels()))


def ids(frame):
    return sorted(r.nid for r in frame.collect())


def test_sample_extents(built):
    assert extents(built) == {
        ("actor", "name"): {(2, 3), (4, 5)}, ("name",): {(7, 11), (12, 13)}, ("title",): {(8, 10), (14, 17)}, ("director", "movie"): {(7, 8)}, ("@movie", "movie"): {(6, 8)},
        ("movie",): {(1, 14)}, ("actor",): {(1, 2), (1, 4), (9, 4), (16, 2)}, ("director",): {(1, 7), (1, 12), (15, 12)}, ("@actor",): {(8, 9), (14, 16)},
        ("@director",): {(14, 15)}, ("@movie",): {(4, 6)}, ("db",): {(0, 1)},
    }
    assert len(summary(built)) == 18
    assert built.automaton.maximal() >= set(EXTRA)


def test_sample_queries(sample, built):
    start = index.seed(sample)
    assert len({x for f, _, t, _ in start.summary_rows() for x in (f, t)}) == 10 and len(summary(start)) == 14
    for own, joins in ((built, 0), (start, 1)):
        assert planner.plan(own.automaton, ("actor", "name")).joins == joins
        assert ids(evaluate.chain(own, ("actor", "name"))) == [3, 5]
        assert ids(evaluate.chain(own, ("movie", "title"))) == [10, 17]
        assert planner.plan(own.automaton, ("movie", "title")).joins == 1
        assert ids(evaluate.chain(own, ("nothing", "name"))) == []
        assert ids(evaluate.chain(own, ("db", "movie"), anchored=True)) == [14]
        assert ids(evaluate.chain(own, ("movie",), anchored=True)) == []
        assert ids(evaluate.evaluate(own, fp.parse("//actor/name[text()='kim']"), sample.values)) == [3]
        assert ids(evaluate.evaluate(own, fp.parse("//name[text()='kim']"), sample.values)) == [3, 11]
        assert ids(evaluate.evaluate(own, fp.parse("/db/movie/@actor=>actor"), sample.values)) == [2]
        assert [tuple(r) for r in evaluate.instances(own, ("director", "movie", "title")).collect()] == [(1, 7, 8, 10)]
    probes = [0]
    built.automaton.resolve(("actor", "name"), probes)
    assert probes == [2]


def test_sample_comparators(sample):
    dps = baselines.determinize(sample)
    assert (dps.states, len(dps.edges)) == (20, 21)
    bps = baselines.bisimulation(sample)
    assert bps.states == 18
    for own in (dps, bps):
        assert ids(own.chain(("actor", "name"))) == [3, 5]
    assert dps.lookups > 0
    with pytest.raises(baselines.SummaryTooLarge):
        baselines.determinize(sample, cap=5)
    trie = baselines.PathValueTrie(sample)
    assert ids(trie.seek(("db", "actor", "name"), "kim")) == [3] and ids(trie.scan(("name",), "kim")) == [3, 11]
    assert ids(trie.seek(("db", "none"), "kim")) == [] and ids(trie.scan(("none",), "kim")) == []
    assert trie.candidates(("name",), "kim").count() >= 2 and trie.blocks == 1


def test_refresh_of_required_paths(spark):
    log = spark.createDataFrame([(1, ["A", "D"]), (2, ["C"]), (3, ["A", "D"])], "qid long, steps array<string>")
    new = mine.mine(log, 0.6, list("ABCD"))
    assert new == {("A",): 2, ("B",): 0, ("C",): 1, ("D",): 2, ("A", "D"): 2}
    old = [("A",), ("B",), ("C",), ("D",), ("B", "D")]
    assert maintain.diff(old, new) == ({("A", "D")}, {("B", "D")}, {("D",)})


def test_update_trace(spark):
    g = from_rows(spark, [(0, "A", 1), (1, "B", 2), (1, "C", 3), (1, "D", 4), (2, "D", 5), (3, "D", 6)])
    labels = {(x,) for x in "ABCD"}
    before = index.build(g, labels | {("B", "D")})
    assert extents(before)[("B", "D")] == {(2, 5)} and extents(before)[("D",)] == {(1, 4), (3, 6)}
    after, report = maintain.update(before, g, labels | {("A", "D")})
    assert extents(after) == {("A",): {(0, 1)}, ("B",): {(1, 2)}, ("C",): {(1, 3)}, ("A", "D"): {(1, 4)}, ("D",): {(2, 5), (3, 6)}}
    assert summary(after) == {((), "A", ("A",)), (("A",), "B", ("B",)), (("A",), "C", ("C",)), (("A",), "D", ("A", "D")), (("B",), "D", ("D",)), (("C",), "D", ("D",))}
    assert report["kept"] == 3


def test_miners(spark):
    log = [["a", "b", "c"]] * 3 + [["a", "c"], ["a", "a", "a"]]
    q = spark.createDataFrame([(i, s) for i, s in enumerate(log)], "qid long, steps array<string>")
    counts = {tuple(r.path): r.n for r in mine.count_subpaths(q).collect()}
    assert counts == {("a",): 5, ("b",): 3, ("c",): 4, ("a", "b"): 3, ("b", "c"): 3, ("a", "b", "c"): 3, ("a", "c"): 1, ("a", "a"): 1, ("a", "a", "a"): 1}
    assert set(mine.mine(q, 0.6, list("abc"))) == {("a",), ("b",), ("c",), ("a", "b"), ("b", "c"), ("a", "b", "c")}
    assert {tuple(r.path) for r in mine.levelwise(q, 0.6).collect()} == {("a",), ("b",), ("c",), ("a", "b"), ("b", "c"), ("a", "b", "c")}
    assert {tuple(r.path): r.n for r in mine.gapped(q, 0.2).collect()}[("a", "c")] == 4
    assert mine.support(q, ("a", "b")) == 0.6
    empty = q.limit(0)
    assert mine.support(empty, ("a",)) is None and mine.mine(empty, 0.5, ["a"]) == {("a",): 0}


def test_recursion_and_references(spark):
    g = from_rows(spark, [(0, "p", 1), (1, "b", 2), (2, "p", 3), (3, "b", 4), (4, "p", 5), (4, "br", 6)])
    own = index.seed(g)
    assert ids(evaluate.descendant(own, "p", "p")) == [3, 5] and ids(evaluate.descendant(own, "b", "br")) == [6]
    assert ids(evaluate.chain(own, ("p", "b", "p"))) == [3, 5]
    assert planner.rewrite(own, "p", "p") is None
    with pytest.raises(ValueError):
        evaluate.descendant(own, "p", "p", mode="rewrite")
    g = from_rows(spark, [(0, "x", 1), (1, "@r", 2), (2, "y", 3), (0, "y", 3)])
    own = index.seed(g)
    assert ids(evaluate.descendant(own, "x", "y")) == [] and ids(evaluate.chain(own, ("x", "@r", "y"))) == [3]


def test_parser():
    assert fp.parse("//a/b/@c=>d[text()='v']") == fp.PathQuery(("a", "b", "@c", "d"), value="v")
    assert fp.parse("//a//b").family == 2 and fp.parse("/a/b").anchored
    for bad in ("a/b", "//", "//a//b//c", "//a//b[text()='x']", "/a//b"):
        with pytest.raises(ValueError):
            fp.parse(bad)


def random_graph(seed):
    rng = random.Random(seed)
    n, alphabet = rng.randrange(2, 11), "abcd"[: rng.choice([3, 4])]
    edges = {(rng.randrange(i), rng.choice(alphabet), i) for i in range(1, n)} | {(rng.randrange(n), rng.choice(alphabet), rng.randrange(n)) for _ in range(rng.randrange(6))}
    labels = {x for _, x, _ in edges}

    def required():
        extra = [tuple(rng.choice(sorted(labels)) for _ in range(rng.randrange(2, 5))) for _ in range(3)]
        return closed(extra, labels)

    return sorted(edges), required(), required(), rng


def brute_classes(edges, members):
    """Classes of all edges by a full fixpoint over (node, class)."""
    a = index.Automaton(members)
    seen, todo, out, moves = {(0, 0)}, [(0, 0)], {}, {}
    while todo:
        v, c = todo.pop()
        for s, x, d in edges:
            if s == v:
                t = a.step(c, x)
                out.setdefault(a.paths[t], set()).add((s, d))
                moves.setdefault((a.paths[c], x, a.paths[t]), set()).add((s, d))
                if (d, t) not in seen:
                    seen.add((d, t))
                    todo.append((d, t))
    return out, {k: len(v) for k, v in moves.items()}


def brute_chain(edges, path):
    at = {s for s, _, _ in edges} | {0}
    for x in path:
        at = {d for s, y, d in edges if y == x and s in at}
    return sorted(at)


def counts_of(built):
    p = built.automaton.paths
    return {(p[f], x, p[t]): n for f, x, t, n in built.summary_rows()}


@pytest.mark.parametrize("seed", range(8))
def test_random_graphs(spark, seed):
    edges, old, new, rng = random_graph(seed)
    g = from_rows(spark, edges)
    built = index.build(g, old)
    want, moves = brute_classes(edges, old)
    assert extents(built) == want and counts_of(built) == moves
    uncovered, false_pairs = maintain.violations(built, g)
    assert uncovered.isEmpty() and false_pairs.isEmpty()
    updated, _ = maintain.update(built, g, new)
    want, moves = brute_classes(edges, new)
    assert extents(updated) == want and counts_of(updated) == moves
    queries = [tuple(rng.choice("abcd") for _ in range(rng.randrange(1, 5))) for _ in range(12)]
    got = {}
    for r in evaluate.batch(updated, list(enumerate(queries))).collect():
        got.setdefault(r.qid, []).append(r.nid)
    for i, q in enumerate(queries):
        assert sorted(got.get(i, [])) == brute_chain(edges, q), q
    assert ids(evaluate.chain(updated, queries[0])) == ids(baselines.traverse(g, queries[0])) == brute_chain(edges, queries[0])
