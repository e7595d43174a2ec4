"""Text logs, XML round trips and the SQL surface."""

from collections import Counter

from pyspark.sql import functions as F

from lpindex import catalog, sql
from lpindex.sources import dom, files


def test_logs(spark, tmp_path):
    (tmp_path / "log.txt").write_text("//a/b\nnonsense\n//a//b\n//a[text()='v']\n")
    got = {(r.query, tuple(r.steps), r.family, r.value) for r in files.read_log(spark, str(tmp_path / "log.txt")).collect()}
    assert got == {("//a/b", ("a", "b"), 1, None), ("//a//b", ("a", "b"), 2, None), ("//a[text()='v']", ("a",), 3, "v")}
    (tmp_path / "log.csv").write_text("query\n//x/y\n")
    assert files.read_log(spark, str(tmp_path / "log.csv"), "csv").first().steps == ["x", "y"]


def test_xml_round_trip(spark, tmp_path):
    n = spark.read.parquet("/root/testdata/sf0.001/nation.parquet").select(F.col("n_regionkey").alias("region"), F.struct("n_name").alias("nation"))
    rows = n.groupBy("region").agg(F.sort_array(F.collect_list("nation")).alias("nation"))
    files.write_xml(rows, str(tmp_path / "x"), "region")
    back = files.read_xml(spark, str(tmp_path / "x"), "region", rows.schema)
    assert sorted(map(str, back.collect())) == sorted(map(str, rows.collect()))


def test_sql_functions(spark):
    sql.register(spark)
    row = spark.sql("SELECT is_label_suffix(array('b'), array('a', 'b')) AS a, is_label_suffix(array('a'), array('a', 'b')) AS b, contains_label_path(array('b', 'c'), array('a', 'b', 'c', 'd')) AS c").first()
    assert tuple(row) == (True, False, True)
    assert {r.path for r in spark.sql("SELECT * FROM label_subpaths(array('a', 'b'))").collect()} == {"a", "b", "a.b"}


def test_label_paths_of_deep_pages(spark):
    """All levels of the deepest pages, against the parsed pages themselves."""
    pages = spark.read.parquet("/root/testdata/sf0.1/pages.parquet").select("html").toPandas()
    want, n = Counter(), 0
    for html in pages.html:
        path, n = {0: "page"}, n + 1
        for parent, token, label, _ in dom.parse(html or ""):
            path[token] = f"{path[parent]}.{label}"
            want[path[token]] += 1
    want["page"] = n
    assert max(p.count(".") for p in want) >= 40
    got = catalog.QUERIES["dom_label_paths"](spark, "/root/testdata/sf0.1").collect()
    assert {r["path"]: r["n"] for r in got} == want
