"""Headline timings, one JSON line.  BENCH_SF_DIR and BENCH_CPUS choose the tables and the cores.

Two graphs: the large irregular one for family 1 on the adaptive index and the seed, and a moderate one with references
whose determinized summary can be built, for the comparisons of all three families with all comparators and the sweep
of thresholds.  Every set is run once to warm up where its time is compared.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402

from lpindex import catalog  # noqa: E402
from lpindex.operators import baselines, index, maintain, mine, workload  # noqa: E402
from lpindex.plans import evaluate, planner  # noqa: E402
from lpindex.sources import graph  # noqa: E402

#: Searches of the path-value trie that are timed: each reads the whole trie, so few are enough for a mean.
PVT_QUERIES = 5


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "16g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    times: dict[str, float] = {}
    facts: dict[str, object] = {}

    def timed(name, f):
        t = time.time()
        out = f()
        times[name] = round(time.time() - t, 2)
        return out

    sink = lambda df: df.write.format("noop").mode("overwrite").save()
    n = catalog.N_QUERIES.get(Path(sf_dir).name, 500)

    def cost(name, own, queries):
        """Joins, extents united and extent rows read, a query."""
        plans = [planner.cost(own, planner.plan(own.automaton, p)) for _, p in queries]
        facts[name] = {k: round(sum(p[k] for p in plans) / len(plans), 2) for k in ("joins", "extents", "rows")}

    # The large irregular graph: family 1, seed and adaptive.
    g, _, queries, adaptive = timed("build_pool_and_adaptive_0_005", lambda: catalog.adaptive(spark, sf_dir, "trade_graph_mid", n, "0.005", 5))
    seed = timed("build_seed", lambda: (s := index.seed(g), s.summary_rows())[0])
    for name, own in (("adaptive", adaptive), ("seed", seed)):
        timed(f"family1_{name}", lambda own=own: sink(evaluate.batch_counts(own, queries)))
        cost(f"family1_{name}", own, queries)
    # An update for a log that has moved on, against a build from nothing.
    moved = spark.createDataFrame([(q, list(p)) for q, p in queries if q % 5 == 1], "qid long, steps array<string>")
    required = mine.mine(moved, "0.005", g.labels())
    updated, report = timed("update", lambda: maintain.update(adaptive, g, required, required))
    facts["update"] = {**report, "rows_all": sum(updated.sizes().values())}
    timed("rebuild", lambda: index.build(g, required, required).summary_rows())

    # The moderate graph with references: all families, all comparators, the sweep.
    f = graph.load(spark, sf_dir, "forum")
    names = workload.pool(workload.root_label_paths(f, 6))
    one, two = workload.family1(names, n), workload.family2(names, 500)
    three = workload.family3(f, 1000, leaves=["lang", "quality", "toxic", "k"])
    log = spark.createDataFrame([(q, list(p)) for q, p in one if q % 5 == 0], "qid long, steps array<string>")
    counts, total, labels = mine.count_subpaths(log).persist(), log.count(), f.labels()
    facts["forum_simple_paths_of_log"] = round(sum(1 for q, p in one if q % 5 == 0 and ".".join(p) in set(names)) / total, 3)
    dps = timed("forum_build_dps", lambda: baselines.determinize(f))
    trie = timed("forum_build_pvt", lambda: baselines.PathValueTrie(f))
    built = {"seed": index.seed(f)}
    for s in catalog.MIN_SUPS:
        r = mine.required_paths(counts, total, s, labels)
        built[f"adaptive_{s.replace('.', '_')}"] = index.build(f, r, r)
    for name, own in built.items():
        timed(f"forum_family1_{name}", lambda own=own: sink(evaluate.batch_counts(own, one)))
        cost(f"forum_family1_{name}", own, one)
        facts[f"forum_size_{name}"] = {"nodes": len({x for a, _, b, _ in own.summary_rows() for x in (a, b)}), "edges": len(own.summary_rows())}
    timed("forum_family1_dps", lambda: sink(dps.chain_counts(one)))
    facts["forum_size_dps"] = {"nodes": dps.states, "edges": len(dps.edges)}
    facts["forum_dps_lookups_per_query"] = {"family1": round(dps.lookups / len({p for _, p in one}), 1)}
    main_ = built["adaptive_0_005"]
    dps.lookups = 0
    for name, run in (("adaptive", lambda: evaluate.descendant_counts(main_, two)), ("seed", lambda: evaluate.descendant_counts(built["seed"], two)), ("dps", lambda: dps.descendant_counts(two))):
        timed(f"forum_family2_{name}", lambda run=run: sink(run()))
    facts["forum_dps_lookups_per_query"]["family2"] = round(dps.lookups / len({x[1:] for x in two}), 1)
    for name, run in (("adaptive", lambda: evaluate.value_counts(main_, f.values, three)), ("seed", lambda: evaluate.value_counts(built["seed"], f.values, three)), ("dps", lambda: dps.value_counts(f.values, three))):
        timed(f"forum_family3_{name}", lambda run=run: sink(run()))
    timed("forum_family3_pvt_five", lambda: [sink(trie.scan(p, v)) for _, p, v in three[:PVT_QUERIES]])
    found = [trie.cost(p, v) for _, p, v in three[:PVT_QUERIES]]
    facts["forum_pvt_per_query"] = {k: round(sum(x[k] for x in found) / len(found), 1) for k in found[0]}
    facts["forum_pvt_1000_projected"] = round(times["forum_family3_pvt_five"] / PVT_QUERIES * 1000, 1)
    ratio = lambda a, b: round(times[a] / max(times[b], 0.01), 2)
    facts["speed_up"] = {
        "family1_seed_to_adaptive": ratio("family1_seed", "family1_adaptive"),
        "rebuild_to_update": ratio("rebuild", "update"),
        **{f"forum_family{i}_{c}_to_adaptive": ratio(f"forum_family{i}_{c}", f"forum_family{i}_adaptive" + ("_0_005" if i == 1 else "")) for i in (1, 2, 3) for c in ("seed", "dps")},
    }
    print(json.dumps({"metric": "query sets and builds", "value": round(sum(times.values()), 2), "unit": "sec", "queries": times, "facts": facts, "n_family1": n, "sf": Path(sf_dir).name}))


if __name__ == "__main__":
    main()
