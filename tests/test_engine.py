"""The adaptive loop, snapshots, comparators on given tables, and the log as a stream."""

import shutil

from lpindex import catalog, engine
from lpindex.operators import baselines, index, mine, workload
from lpindex.plans import evaluate, planner
from lpindex.sources import dom, graph
from lpindex.streaming import log as stream

SF = "/root/testdata/sf0.001"


def ids(frame):
    return sorted(r.nid for r in frame.collect())


def test_loop_and_snapshot(spark, tmp_path):
    g = graph.load(spark, SF, "forum")
    own = engine.AdaptiveEngine(g)
    assert own.refresh(0.5)["added"] == 0
    log = spark.createDataFrame([(i, ["source", "document", "lang"]) for i in range(8)] + [(9, ["user", "view", "@about"])], "qid long, steps array<string>")
    own.observe(log)
    report = own.refresh("0.5")
    assert report["added"] == 3 and planner.plan(own.index.automaton, ("source", "document", "lang")).joins == 0
    engine.save(own.index, str(tmp_path / "ix"))
    again = engine.load(spark, str(tmp_path / "ix"))
    path = ("source", "document", "lang")
    own.observe(spark.createDataFrame([(10 + i, ["user", "view", "k"]) for i in range(40)], "qid long, steps array<string>"))
    told = own.refresh("0.5")
    assert told["removed"] == 3 and 0 < told["rows_written"] < own.index.extents.count()
    assert engine.save(own.index, str(tmp_path / "ix"), min_sup="0.5") == 2
    last = engine.load(spark, str(tmp_path / "ix"))
    assert last.automaton.ids == own.index.automaton.ids and last.extents.exceptAll(own.index.extents).isEmpty()
    for p in (("user", "view", "k"), ("source", "document", "lang"), ("view", "@about", "document")):
        assert ids(evaluate.chain(last, p)) == ids(baselines.traverse(g, p))
    again = engine.load(spark, str(tmp_path / "ix"), 1)
    assert ids(evaluate.chain(again, path)) == ids(baselines.traverse(g, path))
    plan = evaluate.chain(again, path)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "PartitionFilters: [isnotnull(last_label" in plan or "last_label" in plan


def test_methods_agree(spark):
    """All methods give the same nodes on the family that hosts the comparison; thresholds move the sizes as reported."""
    g, names, queries, own = catalog.adaptive(spark, SF, "trade_graph_mid", 60, "0.05", 4)
    start = index.seed(g)
    a, b = evaluate.batch_counts(own, queries).collect(), evaluate.batch_counts(start, queries).collect()
    assert sorted(map(tuple, a)) == sorted(map(tuple, b))
    log = spark.createDataFrame([(q, list(p)) for q, p in workload.family1(names, 500)], "qid long, steps array<string>")
    counts, labels = mine.count_subpaths(log), g.labels()
    sizes = [len(mine.required_paths(counts, 500, s, labels)) for s in ("0.002", "0.01", "0.05")]
    assert sizes[0] > sizes[1] >= sizes[2] >= len(labels)
    for q in [p for _, p in queries if len(p) > 1][:2]:
        assert ids(evaluate.chain(own, q)) == ids(baselines.traverse(g, q))
    for _, x, y in workload.family2(names, 2):
        assert x != y
        assert ids(evaluate.descendant(own, x, y)) == ids(evaluate.descendant(start, x, y, "reach")) == ids(baselines.traverse_descendant(g, x, y))


def test_family_three(spark):
    g = graph.load(spark, SF, "trade_tree")
    start, trie = index.seed(g), baselines.PathValueTrie(g)
    for _, path, value in workload.family3(g, 2):
        want = ids(evaluate.by_value(start, g.values, path, value))
        assert want and ids(trie.scan(path, value)) == want
        cost = trie.cost(path, value)
        assert cost["candidates"] == cost["hits"] + cost["false"] >= len(want) and cost["blocks"] == -(-trie.bytes // 8192)


def test_dom():
    got = dom.parse('<html><!-- <p> --><script>var t="</p>";</script><p class="x"><b>a<p><b>c</p></html><br>')
    assert [(p, x) for p, _, x, _ in got] == [(0, "html"), (1, "script"), (1, "p"), (3, "@class"), (3, "b"), (5, "p"), (6, "b"), (0, "br")]


def test_stream_equals_batch(spark, tmp_path):
    events = spark.read.parquet(f"{SF}/events.parquet")
    names = ["a.b", "a.c", "a.b.d", "e"]
    log = workload.drift_log(names, events, 3)
    want = sorted(map(tuple, stream.support_by_window(log).collect()))
    source = tmp_path / "log"
    log.select("qid", "user_id", "ts", "steps").repartition(4).write.parquet(str(source))
    live = spark.readStream.schema(spark.read.parquet(str(source)).schema).parquet(str(source))
    replay = live.union(live)
    out = stream.support_by_window(stream.clean(replay, "60 days")).writeStream.format("memory").queryName("windows").outputMode("complete").option("checkpointLocation", str(tmp_path / "c1")).trigger(availableNow=True).start()
    out.awaitTermination()
    assert sorted(map(tuple, spark.table("windows").collect())) == want and want
    own, told = engine.AdaptiveEngine(graph.from_rows(spark, [(0, "a", 1), (1, "b", 2), (2, "d", 3), (1, "c", 4), (0, "e", 5)])), []
    run = stream.refresher(own, "0.2", lambda n, r: told.append((n, r)), str(tmp_path / "kept"))
    live.writeStream.foreachBatch(run).option("checkpointLocation", str(tmp_path / "c2")).trigger(availableNow=True).start().awaitTermination()
    assert told and set(own.index.automaton.required()) == set(mine.mine(log, "0.2", own.labels))
    run(spark.createDataFrame([(1, ["e"])], "qid long, steps array<string>"), told[-1][0])  # a replayed batch changes nothing
    assert len(told) == len({n for n, _ in told})
    # After a restart, another engine knows what was observed.
    later = engine.AdaptiveEngine(own.graph)
    again = stream.refresher(later, "0.2", None, str(tmp_path / "kept"))
    again(spark.createDataFrame([(1, ["e"])], "qid long, steps array<string>"), told[-1][0])
    assert later.total == own.total and later.index.automaton.ids.keys() == own.index.automaton.ids.keys()
    assert stream.hit_rate(log, index.class_table(own.index)).where("direct_hit").count() > 0
    assert stream.sessions(log).count() > 0
    shutil.rmtree(source)


def test_comparators_on_whole_query_sets(spark):
    """Families 1 to 3 on a graph with references: the determinized summary, the seed and an adaptive index agree."""
    g, names, queries, own = catalog.adaptive(spark, SF, "forum", 200, "0.01", 6)
    start, dps = index.seed(g), baselines.determinize(g)
    rows = lambda x: sorted(map(tuple, x.collect()))
    assert rows(own_ := evaluate.batch_counts(own, queries)) == rows(dps.chain_counts(queries)) and own_.where("n_results > 0").count()
    pairs = workload.family2(names, 60)
    assert rows(evaluate.descendant_counts(own, pairs)) == rows(evaluate.descendant_counts(start, pairs)) == rows(dps.descendant_counts(pairs))
    texts = workload.family3(g, 60, leaves=["lang", "quality", "toxic", "k"])
    found = rows(evaluate.value_counts(own, g.values, texts))
    assert found == rows(dps.value_counts(g.values, texts)) and all(n > 0 for _, n, _ in found)


def test_skeleton_keeps_branches():
    keys = ["abc", "abd", "b", "bcd", "bce"]
    assert baselines.skeleton(keys) == [[0, 2], [0, 2], [0, 1], [0, 1, 2], [0, 1, 2]]
    assert baselines.skeleton(["x"]) == [[]]
