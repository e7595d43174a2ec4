"""Each query against its DuckDB SQL."""

import pytest

from lpindex.llm.queries import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(same, name):
    same(QUERIES[name], ORACLES[name], "sf0.01")


def test_certified_cutoffs_equal_sql(same):
    """The larger table has labels enough for cutoffs to be certified."""
    got = same(QUERIES["op1_quality_rules"], ORACLES["op1_quality_rules"], "sf0.1")
    assert (~got.kept & ~got.base_failed).sum() > 0
