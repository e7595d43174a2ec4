"""Physical plans: direct hits join nothing, filters reach the scan, no Python on the query path."""

from lpindex import catalog
from lpindex.operators import index
from lpindex.plans import evaluate
from lpindex.sources import graph

SF = "/root/testdata/sf0.001"


def plan_of(frame) -> str:
    return frame._jdf.queryExecution().executedPlan().toString()


def test_direct_hit_has_no_join(spark):
    _, own = catalog.fixed_index(spark, SF, "trade_graph")
    hit = plan_of(evaluate.chain(own, ("customer", "name")))
    assert "Join" not in hit and "Python" not in hit and "PushedFilters: [" in hit
    joined = plan_of(evaluate.chain(own, ("order", "item", "price")))
    assert "LeftSemi" in joined and "Python" not in joined and "Cartesian" not in joined


def test_seed_extents_need_no_shuffle_join(spark):
    own = index.seed(graph.load(spark, SF, "trade_tree"))
    text = plan_of(own.extents)
    assert "SortMergeJoin" not in text and "Exchange hashpartitioning" not in text


def test_value_filter_reaches_the_scan(spark):
    g = graph.load(spark, SF, "trade_tree")
    text = plan_of(g.values.where("value = 'NATION_7'").select("nid"))
    assert "EqualTo(n_name,NATION_7)" in text and "ReadSchema: struct<n_nationkey" in text
