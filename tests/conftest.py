import os
import sys
from pathlib import Path

import duckdb
import pandas as pd
import pytest

ROOT = Path(__file__).resolve().parent.parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"
DATA = Path("/root/testdata")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    folder = tmp_path_factory.mktemp("shared")
    session = (
        SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").config("spark.checkpoint.dir", f"file://{folder}")
        .config("spark.sql.warehouse.dir", str(folder / "warehouse")).getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


def table_rows(frame: pd.DataFrame) -> list[tuple]:
    """Rows in an order and form that don't depend on the engine; columns by name."""
    frame = frame[sorted(frame.columns)]

    def put(v) -> str:
        if v is None or v is pd.NaT or v is pd.NA or (isinstance(v, float) and v != v):
            return "null"
        if isinstance(v, bool) or type(v).__name__ in ("bool", "bool_"):
            return str(int(v))
        if isinstance(v, float):
            return str(int(v)) if v.is_integer() else f"{v:.6g}"
        return str(v)

    return sorted(tuple(put(v) for v in row) for row in frame.astype(object).itertuples(index=False))


@pytest.fixture(scope="session")
def duck():
    kept = {}

    def run(sf: str, sql: str) -> pd.DataFrame:
        if sf not in kept:
            kept[sf] = duckdb.connect()
            for t in TABLES:
                kept[sf].sql(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{sf}/{t}.parquet'")
        return kept[sf].sql(sql).df()

    return run


@pytest.fixture(scope="session")
def same(spark, duck):
    """Asserts that a query and its SQL give the same columns and rows; returns the rows."""

    def check(query, sql: str, sf: str = "sf0.001", ordered_columns: bool = False):
        got = query(spark, f"{DATA}/{sf}").toPandas()
        want = duck(sf, sql)
        assert sorted(got.columns) == sorted(want.columns)
        a, b = table_rows(got), table_rows(want)
        assert len(a) == len(b)
        assert a == b, [x for x in zip(a, b, strict=True) if x[0] != x[1]][:5]
        return got

    return check
