"""Odd rows and properties of quality rules, decontamination, URL filters and toxicity."""

import math
from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lpindex.llm import decontaminate, quality_rules, toxicity, url_rules
from lpindex.llm.common import skew_left_join, table
from lpindex.llm.queries import URL_RULES, QUERIES

SF = "/root/testdata/sf0.1"


def test_binomial_bound():
    for n, risk, delta in ((50, 0.1, 0.05), (400, 0.02, 0.01), (5, 0.01, 0.01), (0, 0.1, 0.1)):
        k = quality_rules.most_rejected(n, risk, delta)
        tail = lambda k: sum(math.comb(n, j) * risk**j * (1 - risk) ** (n - j) for j in range(k + 1))
        assert (k < 0 or tail(k) <= delta) and (k >= n or tail(k + 1) > delta)


def test_certified_cutoffs(spark):
    """Rows of a stratum with junk: the cutoff rejects it and spares the good; other strata lose nothing."""
    rows = [(i, "word " * 5 + " ".join(f"w{i}x{j}" for j in range(40)) + ("".join(f" #{j}##" for j in range(30)) if i % 10 == 0 else ""), "a" if i < 4000 else "b") for i in range(4400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    labels = docs.select("doc_id", (F.col("doc_id") % 10 != 0).cast("int").alias("quality"))
    out = quality_rules.judge(docs, labels).groupBy("lang", (F.col("doc_id") % 10 == 0).alias("junk"), "kept").count().collect()
    got = {(r.lang, r.junk, r.kept) for r in out}
    assert got == {("a", True, False), ("a", False, True), ("b", True, True), ("b", False, True)}


def test_odd_quality_rows(spark):
    rows = [(1, None, None), (2, "", "en"), (2, "", "en"), (3, "a b c d e " * 40, "en"), (None, " ".join(f"w{i}" for i in range(5000)), None), (4, "one line of words\n\none line of words\n x", "de")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").selectExpr("*", "7 as n_words", "true as kept")
    got = {(r.doc_id, r.n_words, r.n_dup_lines, r.n_repeat_words, r.base_failed, r.kept) for r in quality_rules.judge(docs, spark.createDataFrame([], "doc_id long, quality int")).collect()}
    assert got == {(1, 0, 0, 0, True, False), (2, 0, 0, 0, True, False), (3, 200, 0, 200, True, False), (None, 5000, 0, 0, False, True), (4, 9, 1, 0, True, False)}


def test_odd_contamination(spark):
    item = " ".join(f"q{i}" for i in range(20))
    bench = spark.createDataFrame([("10", item), ("9", "Tiny item!"), (None, "no id here"), ("8", None), ("7", "...")], "item_id string, text string")
    rows = [(1, None), (2, ""), (3, f"x {item.upper()} y"), (4, "a tiny, ITEM b"), (5, " ".join(item.split()[:12])), (6, "no-id-here " + "z " * 100), (None, item + " gap " + item)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "3 as n_hit", "'q' as items")
    for block in (8 << 20, 30):  # one pass, and one for each item
        got = {(r.doc_id, r.n_words, r.n_hit, tuple(r["items"])) for r in decontaminate.scan(docs, bench, block_bytes=block).collect()}
        assert got == {(1, 0, 0, ()), (2, 0, 0, ()), (3, 22, 20, ("10",)), (4, 4, 2, ("9",)), (5, 12, 0, ()), (6, 103, 3, ()), (None, 41, 40, ("10",))}
    cut = {r.doc_id: r.text for r in decontaminate.remove_spans(docs, bench).collect()}
    assert cut[3] == "x  y" and cut[4] == "a  b" and cut[None] == " gap " and cut[1] is None
    assert {r.doc_id for r in decontaminate.drop_documents(docs, bench).collect()} == {1, 2, 5, 6}
    assert decontaminate.scan(docs.limit(0), bench).count() == 0 and decontaminate.scan(docs, bench.limit(0)).where("n_hit > 0").count() == 0


def test_odd_urls(spark):
    rows = [(1, None), (2, "no scheme"), (3, "http://Example.COM/en/x?q#f"), (4, "a://www.example.com/en/"), (5, "http://b.net/fr/1"), (5, "http://b.net/fr/1"), (6, "http://com"), (7, "x://netfr/fr/"), (8, "http://notexample.com/en/")]
    pages = spark.createDataFrame(rows, "page_id long, url string").selectExpr("*", "'h' as host", "1 as short")
    for most in (100_000, 1):  # broadcast rules, and shuffled ones
        out = url_rules.judge(pages, url_rules.rule_frame(spark, URL_RULES), broadcast_rules=most)
        got = sorted((r.page_id, r.host, r.path, str(r.rule), r.verdict) for r in out.collect())
        assert got == [
            (1, "", "", "None", "allow"), (2, "", "", "None", "allow"), (3, "example.com", "/en/x", "example.com/en/", "block"), (4, "www.example.com", "/en/", "www.example.com/en/", "allow"),
            (5, "b.net", "/fr/1", "net/fr/", "block"), (5, "b.net", "/fr/1", "net/fr/", "block"), (6, "com", "", "None", "allow"), (7, "netfr", "/fr/", "None", "allow"), (8, "notexample.com", "/en/", "com/", "allow"),
        ]
    assert url_rules.judge(pages.limit(0), url_rules.rule_frame(spark, URL_RULES)).count() == 0


def test_toxicity_on_held_out_rows(spark):
    out = QUERIES["op6_toxicity"](spark, SF).join(spark.read.parquet(f"{SF}/labels.parquet"), "doc_id").where("held_out").toPandas()
    ranks, toxic = out.score.rank(), out.toxic == 1
    auc = (ranks[toxic].sum() - toxic.sum() * (toxic.sum() + 1) / 2) / (toxic.sum() * (~toxic).sum())
    assert auc > 0.95 and out.score.between(0, 1).all() and out[out.predicted == 1].toxic.mean() > 0.9


def test_odd_toxicity(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (2, ""), (None, "x y"), (3, "a " * 50_000)], "doc_id long, text string").selectExpr("*", "'s' as score")
    model = toxicity.fit(docs, spark.createDataFrame([(1, 1), (2, None), (3, 0)], "doc_id long, toxic int"))
    rows = toxicity.score(docs, model).collect()
    assert len(rows) == 5 and all(0 <= r.score <= 1 for r in rows)
    none = toxicity.fit(docs, spark.createDataFrame([], "doc_id long, toxic int"))
    assert none.shape[0] == 1 and {r.predicted for r in toxicity.score(docs, none).collect()} == {0}


def test_ftrl_equals_a_plain_loop():
    """The updates coordinate by coordinate, with dicts."""
    rng = np.random.default_rng(2)
    examples = [np.unique(rng.integers(0, 50, rng.integers(0, 12))) for _ in range(200)]
    labels = np.array([float((x < 10).sum() > 1) for x in examples])
    alpha, beta, l1, l2 = 0.7, 1.0, 0.5, 0.3
    z, n = defaultdict(float), defaultdict(float)
    free = {"bias"}

    def weight(k):
        if k in free:
            return -z[k] / ((beta + math.sqrt(n[k])) / alpha)
        return 0.0 if abs(z[k]) <= l1 else (math.copysign(l1, z[k]) - z[k]) / ((beta + math.sqrt(n[k])) / alpha + l2)

    for _ in range(3):
        for x, y in zip(examples, labels, strict=True):
            keys = [*x.tolist(), "bias"]
            w = {k: weight(k) for k in keys}
            g = 1 / (1 + math.exp(-sum(w.values()))) - y
            for k in keys:
                z[k] += g - (math.sqrt(n[k] + g * g) - math.sqrt(n[k])) / alpha * w[k]
                n[k] += g * g
    got, bias = toxicity.ftrl(examples, labels, 64, 3, alpha, beta, l1, l2)
    assert np.allclose(got, [weight(k) for k in range(64)], atol=1e-9) and abs(bias - weight("bias")) < 1e-9
    assert 0 < (got == 0).sum() < 64


def test_a_hot_key_is_not_shuffled(spark):
    """Half of the rows have one key, a fifth have none: the largest task of the join's shuffle is like the others."""
    left = spark.range(40_000).selectExpr("id", "case when id % 2 = 0 then 'hot' when id % 5 <> 1 then concat('k', id % 4001) end as k", "id as v")
    right = table(spark.range(4001).selectExpr("concat('k', id) as k", "id as w").union(spark.createDataFrame([("hot", -1)], "k string, w long")))
    out = skew_left_join(left, right, ["k"])
    plain = left.join(right, "k", "left").select("id", "k", "v", "w")
    assert out.count() == 40_000 and out.exceptAll(plain).isEmpty()
    # Only the rows that the shuffled branch joins are dealt by key.
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert "Union" in plan and "__s = 0" not in plan
    far = out._jdf.queryExecution().optimizedPlan().children().apply(1)
    rows = DataFrame(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, far), spark)
    assert 0 < rows.count() < 20_000 and rows.where("k = 'hot' or k is null").count() == 0
    sizes = [r["count"] for r in rows.repartition(8, "k").groupBy(F.spark_partition_id()).count().collect()]
    assert max(sizes) < 2 * sorted(sizes)[len(sizes) // 2]
