"""Queries on families of rules need no table of all edges; odd keys fall back to it."""

import pytest
from pyspark.sql import functions as F

from lpindex.catalog import ORACLES, QUERIES, fixed_index
from lpindex.operators.baselines import BlockSummary, bisimulation
from lpindex.operators.cells import Blocks, Cells, Unreached, path_cells
from lpindex.operators.index import CellIndex
from lpindex.plans import evaluate
from lpindex.sources import graph
from lpindex.sources.stars import Stars, node_type

SF = "/root/testdata/sf0.001"
#: Queries that are answered by cells.
BY_CELLS = [
    "adaptive_summary_edges",
    "family1_hit",
    "family2_all",
    "target_edge_sets_graph",
    "storage_saving",
    "incremental_summary_edges",
    "incremental_extents",
    "family3_result",
    "family3_hit",
    "family3_all",
    "family1_join",
    "family1_deref",
    "family1_all",
    "document_order_page",
    "bps_tree_blocks",
    "family1_bps",
    "soundness_violations",
]


@pytest.mark.parametrize("name", BY_CELLS)
def test_no_edge_table(monkeypatch, same, name):
    def none(self):
        raise AssertionError("the edges were asked for as a table")

    monkeypatch.setattr(graph.Graph, "edges", property(none))
    same(QUERIES[name], ORACLES[name])


def _refused(what):
    def none(self):
        raise AssertionError(f"{what} was asked for")

    return property(none)


@pytest.mark.parametrize("name", ["family1_hit", "family1_join", "family1_deref", "family3_hit", "family3_result", "document_order_page"])
def test_ends_take_no_counts(monkeypatch, same, name):
    """The ends of one path are read off the cells: no table is counted by cell, and no extents are joined."""
    monkeypatch.setattr(Cells, "counts", _refused("counts"))
    monkeypatch.setattr(CellIndex, "extents", _refused("extents"))
    same(QUERIES[name], ORACLES[name])


def _passes(monkeypatch) -> list[bool]:
    made, counted = [], Cells._counted

    def noted(self, sums):
        made.append(sums)
        return counted(self, sums)

    monkeypatch.setattr(Cells, "_counted", noted)
    return made


@pytest.mark.parametrize("name", ["target_edge_sets_graph", "incremental_extents", "family1_all", "family2_all"])
def test_sums_take_one_pass(monkeypatch, same, name):
    """Rows are counted once, with their sums, for all classes of an index and of its update."""
    made = _passes(monkeypatch)
    same(QUERIES[name], ORACLES[name])
    assert made == [True]


@pytest.mark.parametrize("name", ["storage_saving", "incremental_summary_edges"])
def test_counts_take_one_pass(monkeypatch, same, name):
    made = _passes(monkeypatch)
    same(QUERIES[name], ORACLES[name])
    assert made == [False]


@pytest.mark.parametrize("name", ["structure_trade_tree", "structure_trade_tree_mixed"])
def test_structure_numbers_no_rows(monkeypatch, spark, name):
    """Sizes of summaries need no ids."""

    def none(self, table, rules, kept=False):
        raise AssertionError("rows were numbered")

    monkeypatch.setattr(Stars, "numbered", none)
    assert QUERIES[name](spark, SF).count() == 7


def test_texts_are_numbered_once(monkeypatch, same):
    """Drawing the queries and answering them read the same numbered rows."""
    made, scan = [], graph._scan

    def noted(spark, sf_dir, table, by=None):
        made.append(by)
        return scan(spark, sf_dir, table, by)

    monkeypatch.setattr(graph, "_scan", noted)
    same(QUERIES["family3_all"], ORACLES["family3_all"])
    assert made.count("l_orderkey") == 1


def _numbered(monkeypatch) -> list:
    """The rows that are numbered, by call."""
    made, numbered = [], Stars.numbered

    def noted(self, table, rules, *more, **named):
        out = numbered(self, table, rules, *more, **named)
        if "rk" in out.columns:
            made.append(out)
        return out

    monkeypatch.setattr(Stars, "numbered", noted)
    return made


def test_only_asked_rows_are_kept(monkeypatch, same):
    """Of the rows of lineitem, only those that hold an asked text are kept with their numbers and looked up."""
    made = _numbered(monkeypatch)
    same(QUERIES["family3_all"], ORACLES["family3_all"])
    assert made
    assert all([r[0] for r in rows.select("l_returnflag").distinct().collect()] == ["R"] for rows in made)


def test_texts_are_counted_by_cell(monkeypatch, same):
    """Nodes that hold an asked text are counted by cell and text, once each, before they are told by plan."""
    asked, edges = [], Cells.edges

    def noted(self, labels, targets, value=False):
        asked.extend(targets.values())
        return edges(self, labels, targets, value)

    monkeypatch.setattr(Cells, "edges", noted)
    same(QUERIES["family3_all"], ORACLES["family3_all"])
    assert asked
    assert all(len(x) == 1 for x in asked)


def test_a_page_numbers_few_rows(monkeypatch, same):
    """The rows of a page are found before they are numbered."""
    made = _numbered(monkeypatch)
    same(QUERIES["document_order_page"], ORACLES["document_order_page"])
    assert made
    assert all(100 <= rows.count() < 200 for rows in made)


@pytest.mark.parametrize("keys", ["l_orderkey", "-l_orderkey", "l_orderkey % 2"])
def test_pages_of_odd_keys(spark, tmp_path, keys):
    """Pages are the same as those of all nodes, for few rows, keys below zero, many rows in one order, and limits beyond the end."""
    for t in ("region", "nation", "customer", "supplier", "part"):
        spark.read.parquet(f"{SF}/{t}.parquet").write.parquet(f"{tmp_path}/{t}.parquet")
    own = spark.read.parquet(f"{SF}/orders.parquet").where("o_orderkey < 40")
    items = spark.read.parquet(f"{SF}/lineitem.parquet").where("l_orderkey < 40").limit(60).withColumn("l_orderkey", F.expr(f"CAST({keys} AS BIGINT)")).localCheckpoint()
    own.withColumn("o_orderkey", F.expr(f"CAST({keys.replace('l_', 'o_')} AS BIGINT)")).dropDuplicates(["o_orderkey"]).write.parquet(f"{tmp_path}/orders.parquet")
    items.write.parquet(f"{tmp_path}/lineitem.parquet")
    _, built = fixed_index(spark, str(tmp_path), "trade_graph")
    assert isinstance(built, CellIndex)
    every = [r.nid for r in evaluate.in_document_order(evaluate.chain(built, ("order", "item"))).collect()]
    assert len(every) == 60
    for n in (1, 7, 59, 60, 100):
        assert [r.nid for r in evaluate.page(built, ("order", "item"), n).collect()] == every[:n]


def _blocks_of(summary):
    """Blocks as sets of nodes, and the edges between them."""
    own: dict[int, set[int]] = {}
    for r in summary.members.collect():
        own.setdefault(r.state_id, set()).add(r.nid)
    sets = {i: frozenset(x) for i, x in own.items()}
    return set(sets.values()), {(sets[a], x, sets[b]) for a, x, b in summary.edges}, summary.states


@pytest.mark.parametrize(("family", "orders"), [("trade_graph", "true"), ("trade_graph_mid", "o_custkey % 4 <> 0 AND o_orderkey < 200")])
def test_blocks_are_the_bisimulation(spark, family, orders, tmp_path):
    """Blocks told by cells have the nodes and edges of those refined over the table of edges, customers without orders included."""
    for t in ("region", "nation", "customer", "supplier", "part"):
        spark.read.parquet(f"{SF}/{t}.parquet").write.parquet(f"{tmp_path}/{t}.parquet")
    kept = spark.read.parquet(f"{SF}/orders.parquet").where(orders)
    kept.write.parquet(f"{tmp_path}/orders.parquet")
    items = spark.read.parquet(f"{SF}/lineitem.parquet")
    items.join(kept, items.l_orderkey == kept.o_orderkey, "left_semi").write.parquet(f"{tmp_path}/lineitem.parquet")
    made = bisimulation(graph.load(spark, str(tmp_path), family))
    assert isinstance(made, BlockSummary)
    g = graph.load(spark, str(tmp_path), family)
    g.stars = None
    assert _blocks_of(made) == _blocks_of(bisimulation(g))


def _without_orders(spark, folder) -> None:
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        rows = spark.read.parquet(f"{SF}/{t}.parquet")
        (rows.where("o_orderkey % 3 <> 0") if t == "orders" else rows).write.parquet(f"{folder}/{t}.parquet")


def test_blocks_take_no_missing_sources(spark, tmp_path):
    _without_orders(spark, tmp_path)
    with pytest.raises(Unreached):
        Blocks(graph.load(spark, str(tmp_path), "trade_graph").stars)


def test_missing_sources_are_noticed(spark, tmp_path):
    """Rows of lineitem whose orders aren't there keep the hub from being passed over."""
    _without_orders(spark, tmp_path)
    for folder, whole in ((SF, True), (str(tmp_path), False)):
        g = graph.load(spark, folder, "trade_tree")
        rule = next(r for r in g.stars.rules if "l_orderkey" in r.src)
        assert path_cells(g)._covered(rule.table, rule.src, node_type(rule.src)) is whole
