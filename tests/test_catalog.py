"""Each registered query against its DuckDB SQL."""

import pytest

from lpindex.catalog import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(same, name):
    same(QUERIES[name], ORACLES[name])


def test_names():
    assert set(ORACLES) <= set(QUERIES)


@pytest.mark.parametrize("name", ["approx_sources", "subpaths_lateral", "page_links_dom", "dom_label_paths", "dps_graph_states", "family2_recursive_tags", "gapped_mining"])
def test_queries_without_sql_run(spark, name):
    assert QUERIES[name](spark, "/root/testdata/sf0.001").count() > 0


def test_sketches_are_close(spark):
    exact = {r.label: r for r in QUERIES["distinct_sources"](spark, "/root/testdata/sf0.001").collect()}
    for r in QUERIES["approx_sources"](spark, "/root/testdata/sf0.001").collect():
        assert abs(r.parents - exact[r.label].parents) <= 0.06 * exact[r.label].parents + 1 and abs(r.children - exact[r.label].children) <= 0.05 * exact[r.label].children + 1


def test_region_descendants_have_no_row_limit(spark, same):
    """Spark's recursive queries end with an error beyond this many rows; the levels must not depend on it."""
    spark.conf.set("spark.sql.cteRecursionRowLimit", "100")
    try:
        same(QUERIES["region_descendants_recursive"], ORACLES["region_descendants_recursive"])
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")


def test_draw_hash_reads_the_events(spark):
    rows = QUERIES["draw_hash"](spark, "/root/testdata/sf0.001")
    assert rows.count() == spark.read.parquet("/root/testdata/sf0.001/events.parquet").count() and rows.inputFiles()


def test_suffix_theta_join_reads_the_items(spark, same):
    """Paths come from the table: the labels of its flags, states and lines."""
    got = same(QUERIES["suffix_theta_join"], ORACLES["suffix_theta_join"])
    assert {p.split(".")[0].split("_")[0] for p in got["long"]} == {"item", "status"} and ("line_1", "status_F.line_1") in set(zip(got["short"], got["long"], strict=True))
