"""Operator queries on the given tables: what users of the engine need around it."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lpindex.catalog import load, query
from lpindex.functions import paths as fp
from lpindex.storage import cut


@query("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 2) AS net FROM lineitem WHERE l_returnflag = 'R' AND l_discount > 0.05")
def scan_filter_project(spark, sf_dir):
    rows = load(spark, sf_dir, "lineitem").where("l_returnflag = 'R' AND l_discount > 0.05")
    return rows.select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 2).alias("net"))


@query("SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%ring%' OR p_size BETWEEN 10 AND 12")
def like_filter(spark, sf_dir):
    return load(spark, sf_dir, "part").where(F.col("p_name").like("%ring%") | F.col("p_size").between(10, 12)).select("p_partkey", "p_name")


@query("SELECT c_custkey, label, value FROM (SELECT c_custkey, c_name AS name, c_mktsegment AS segment FROM customer) UNPIVOT (value FOR label IN (name, segment))")
def leaf_unpivot(spark, sf_dir):
    rows = load(spark, sf_dir, "customer").select("c_custkey", F.col("c_name").alias("name"), F.col("c_mktsegment").alias("segment"))
    return rows.unpivot("c_custkey", ["name", "segment"], "label", "value")


@query("SELECT r_name, n_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def fk_edge_join_broadcast(spark, sf_dir):
    return load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("r_name", "n_name")


@query("SELECT o_orderkey, count(*) AS items FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def fk_edge_join_merge(spark, sf_dir):
    items = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"))
    return load(spark, sf_dir, "orders").select("o_orderkey").hint("merge").join(items, "o_orderkey").groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("items"))


@query("SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def orders_without_items(spark, sf_dir):
    return load(spark, sf_dir, "orders").select("o_orderkey").join(load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_anti")


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')")
def customers_with_urgent(spark, sf_dir):
    urgent = load(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("c_custkey"))
    return load(spark, sf_dir, "customer").select("c_custkey").join(urgent, "c_custkey", "left_semi")


@query("""SELECT p.event_id AS purchase_id, v.event_id AS view_id FROM
 (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS r FROM events) p ASOF LEFT JOIN
 (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS r FROM events) WHERE event_type = 'view') v
 ON p.user_id = v.user_id AND p.r > v.r WHERE p.event_type = 'purchase'""")
def last_view_before_purchase(spark, sf_dir):
    """As-of pairing by one window a user instead of a range join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    view = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return load(spark, sf_dir, "events").withColumn("view_id", view).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "view_id")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def workload_rollup(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def workload_cube(spark, sf_dir):
    return load(spark, sf_dir, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT conv_id, turn, lag(role) OVER (PARTITION BY conv_id ORDER BY turn) AS before, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS after FROM conversations")
def reply_pairs(spark, sf_dir):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return load(spark, sf_dir, "conversations").select("conv_id", "turn", F.lag("role").over(w).alias("before"), F.lead("role").over(w).alias("after"))


@query("""SELECT event_type, day, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week
FROM (SELECT event_type, datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS day, count(*) AS n FROM events GROUP BY ALL)""")
def moving_support_7d(spark, sf_dir):
    daily = load(spark, sf_dir, "events").groupBy("event_type", F.datediff("ts", F.lit("2024-01-01").cast("date")).cast("long").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("event_type").orderBy("day").rangeBetween(-6, 0)
    return daily.select("event_type", "day", F.sum("n").over(w).cast("long").alias("week"))


@query("SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY event_type")
def props_json(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("total"))


@query("SELECT event_id AS qid, (event_id * 2654435761 + 40503) % 4294967296 AS h FROM events")
def draw_hash(spark, sf_dir):
    """The draw of each logged event as a query number."""
    from lpindex.operators.workload import draw

    return load(spark, sf_dir, "events").select(F.col("event_id").alias("qid"), draw(F.col("event_id"), 1).alias("h"))


@query("SELECT page_id, list_contains(s, 'en') AS has_en, len(s) AS parts FROM (SELECT page_id, string_split(url, '/') AS s FROM pages)")
def path_arrays(spark, sf_dir):
    steps = F.split("url", "/")
    return load(spark, sf_dir, "pages").select("page_id", fp.contains_col(steps, F.array(F.lit("en"))).alias("has_en"), F.size(steps).cast("long").alias("parts"))


@query("SELECT label, count(*) AS n, CAST(round(sum(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x))) / count(*), 3) * 1000 AS BIGINT) AS mean_norm FROM embeddings GROUP BY label")
def vector_norms(spark, sf_dir):
    norm = F.aggregate("embedding", F.lit(0.0), lambda acc, x: acc + x.cast("double") * x.cast("double"))
    return load(spark, sf_dir, "embeddings").groupBy("label").agg(F.count(F.lit(1)).alias("n"), (F.round(F.sum(norm) / F.count(F.lit(1)), 3) * 1000).cast("long").alias("mean_norm"))


@query("SELECT date_trunc('week', ts) AS week, count(*) AS n FROM events GROUP BY 1")
def log_by_week(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy(F.date_trunc("week", "ts").cast("timestamp_ntz").alias("week")).agg(F.count(F.lit(1)).alias("n"))


_BELOW_REGION = """WITH RECURSIVE w(kind, k) AS (
  SELECT 'region' AS kind, CAST(0 AS BIGINT) AS k
  UNION ALL
  SELECT t.kind, t.k FROM w JOIN ({tree}) t ON t.up_kind = w.kind AND t.up = w.k)
SELECT kind, count(*) AS n FROM w GROUP BY kind"""
_TREE = """SELECT 'nation' AS kind, CAST(n_nationkey AS BIGINT) AS k, 'region' AS up_kind, CAST(n_regionkey AS BIGINT) AS up FROM nation
  UNION ALL SELECT 'customer', CAST(c_custkey AS BIGINT), 'nation', CAST(c_nationkey AS BIGINT) FROM customer
  UNION ALL SELECT 'supplier', CAST(s_suppkey AS BIGINT), 'nation', CAST(s_nationkey AS BIGINT) FROM supplier
  UNION ALL SELECT 'order', CAST(o_orderkey AS BIGINT), 'customer', CAST(o_custkey AS BIGINT) FROM orders"""


@query(_BELOW_REGION.format(tree=_TREE))
def region_descendants_recursive(spark, sf_dir):
    """All that stands below one region, level by level until a level is empty; counted by kind.

    Spark's own recursive queries end with an error beyond a number of rows (``spark.sql.cteRecursionRowLimit``), so each level
    is a join of its own, kept in the shared folder: any size, and rows as often as ``UNION ALL`` has them.
    """
    steps = [("nation", "n_nationkey", "region", "n_regionkey"), ("customer", "c_custkey", "nation", "c_nationkey"), ("supplier", "s_suppkey", "nation", "s_nationkey"), ("orders", "o_orderkey", "customer", "o_custkey")]
    rows = lambda t, key, up_kind, up: load(spark, sf_dir, t).select(F.lit(t.removesuffix("s")).alias("kind"), F.col(key).cast("long").alias("k"), F.lit(up_kind).alias("up_kind"), F.col(up).cast("long").alias("up"))
    tree = reduce(DataFrame.unionByName, [rows(*x) for x in steps])
    level = spark.range(1).select(F.lit("region").alias("kind"), F.lit(0).cast("long").alias("k"))
    levels = []
    while not level.isEmpty():
        levels.append(level)
        above = level.select(F.col("kind").alias("up_kind"), F.col("k").alias("up"))
        level = cut(tree.join(above, ["up_kind", "up"]).select("kind", "k"))
    return reduce(DataFrame.unionByName, levels).groupBy("kind").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_id FROM events WHERE event_id % 10 = 3")
def log_sample(spark, sf_dir):
    """A sampling operator: a tenth of the log by its key."""
    return load(spark, sf_dir, "events").where("event_id % 10 = 3").select("event_id")


@query("SELECT event_type FROM events GROUP BY event_type HAVING count(*) > (SELECT avg(n) FROM (SELECT count(*) AS n FROM events GROUP BY event_type))")
def scalar_exists_subqueries(spark, sf_dir):
    counts = load(spark, sf_dir, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    return counts.join(F.broadcast(counts.agg(F.avg("n").alias("mean"))), F.col("n") > F.col("mean")).select("event_type")


def _edges(family: str = "trade_graph") -> str:
    from lpindex.sources.families import duckdb_edges

    return f"WITH e AS MATERIALIZED ({duckdb_edges(family)})"


def _graph(spark, sf_dir, family: str = "trade_graph"):
    from lpindex.sources import graph

    return graph.load(spark, sf_dir, family)


@query("PIVOT (SELECT p_brand, p_type FROM part) ON p_type IN ('BUILDING', 'MACHINERY') USING count(*) GROUP BY p_brand")
def type_pivot(spark, sf_dir):
    return load(spark, sf_dir, "part").groupBy("p_brand").pivot("p_type", ["BUILDING", "MACHINERY"]).count().na.fill(0)


@query("""WITH a AS (SELECT event_type, count(*) AS n FROM events WHERE event_id % 2 = 0 GROUP BY 1 HAVING count(*) > 50), b AS (SELECT event_type, count(*) AS n FROM events WHERE user_id % 2 = 0 GROUP BY 1 HAVING count(*) > 50)
SELECT coalesce(a.event_type, b.event_type) AS event_type, CASE WHEN a.n IS NULL THEN 'added' WHEN b.n IS NULL THEN 'removed' ELSE 'kept' END AS change FROM a FULL JOIN b ON a.event_type = b.event_type""")
def full_outer_diff(spark, sf_dir):
    """Added, removed and kept keys of two thresholded counts."""
    e = load(spark, sf_dir, "events")
    part = lambda cond, n: e.where(cond).groupBy("event_type").agg(F.count(F.lit(1)).alias(n)).where(F.col(n) > 50)
    both = part("event_id % 2 = 0", "a").join(part("user_id % 2 = 0", "b"), "event_type", "full")
    return both.select("event_type", F.when(F.col("a").isNull(), "added").when(F.col("b").isNull(), "removed").otherwise("kept").alias("change"))


@query("""WITH logged AS (SELECT DISTINCT ['item_' || l_returnflag, 'status_' || l_linestatus, 'line_' || l_linenumber] AS s FROM lineitem),
r AS (SELECT DISTINCT array_to_string(s[i : j], '.') AS p FROM (SELECT s, i, unnest(range(i, len(s) + 1)) AS j FROM (SELECT s, unnest(range(1, len(s) + 1)) AS i FROM logged)))
SELECT a.p AS short, b.p AS long FROM r a JOIN r b ON ends_with(b.p, '.' || a.p)""")
def suffix_theta_join(spark, sf_dir):
    """Pairs of label paths of the items of which one is a proper suffix of the other: a theta join of two small sets."""
    steps = [F.concat(F.lit(name), F.col(c).cast("string")) for name, c in (("item_", "l_returnflag"), ("status_", "l_linestatus"), ("line_", "l_linenumber"))]
    logged = load(spark, sf_dir, "lineitem").select(F.array(*steps).alias("steps")).distinct()
    r = cut(logged.select(F.explode(fp.subpaths_col(F.col("steps"))).alias("s")).distinct())
    pairs = r.alias("a").join(F.broadcast(r.alias("b")), fp.is_suffix_col(F.col("a.s"), F.col("b.s")) & (F.size("a.s") < F.size("b.s")))
    return pairs.select(fp.dotted(F.col("a.s")).alias("short"), fp.dotted(F.col("b.s")).alias("long"))


@query(f"{_edges()} SELECT label, count(*) AS n FROM e GROUP BY label")
def label_counts(spark, sf_dir):
    return _graph(spark, sf_dir).edges.groupBy("label").agg(F.count(F.lit(1)).alias("n"))


@query(f"{_edges()} SELECT label, count(DISTINCT src) AS parents, count(DISTINCT dst) AS children FROM e GROUP BY label")
def distinct_sources(spark, sf_dir):
    return _graph(spark, sf_dir).edges.groupBy("label").agg(F.countDistinct("src").alias("parents"), F.countDistinct("dst").alias("children"))


@query()
def approx_sources(spark, sf_dir):
    """The sketched twin: HyperLogLog estimates with a relative error of 2 %."""
    return _graph(spark, sf_dir).edges.groupBy("label").agg(F.approx_count_distinct("src", 0.02).alias("parents"), F.hll_sketch_estimate(F.hll_sketch_agg("dst", 14)).alias("children"))


@query(f"{_edges()} SELECT label, min(n) AS low, quantile_disc(n, 0.5) AS mid, max(n) AS high FROM (SELECT label, src, count(*) AS n FROM e GROUP BY ALL) GROUP BY label")
def fanout_quantiles(spark, sf_dir):
    per = _graph(spark, sf_dir).edges.groupBy("label", "src").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("label").agg(F.min("n").alias("low"), F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY n)").cast("long").alias("mid"), F.max("n").alias("high"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def workload_sets(spark, sf_dir):
    rows = load(spark, sf_dir, "lineitem")
    return rows.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT p_brand, p_type, n FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY n DESC, p_type) AS r FROM (SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY ALL)) WHERE r <= 3")
def top3_per_group(spark, sf_dir):
    """A top-k report."""
    w = Window.partitionBy("p_brand").orderBy(F.desc("n"), "p_type")
    counts = load(spark, sf_dir, "part").groupBy("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n"))
    return counts.withColumn("r", F.row_number().over(w)).where("r <= 3").drop("r")


def _two_results(spark, sf_dir):
    from lpindex.operators import index
    from lpindex.plans import evaluate

    own = index.seed(_graph(spark, sf_dir))
    return evaluate.chain(own, ("region", "nation", "name")), evaluate.chain(own, ("supplier", "@home", "nation", "name"))


_A = "SELECT DISTINCT e2.dst AS nid FROM e e1 JOIN e e2 ON e2.src = e1.dst WHERE e1.label = 'nation' AND e2.label = 'name' AND e1.src IN (SELECT dst FROM e WHERE label = 'region')"
_B = "SELECT DISTINCT e3.dst AS nid FROM e e1 JOIN e e2 ON e2.src = e1.dst JOIN e e3 ON e3.src = e2.dst WHERE e1.label = '@home' AND e2.label = 'nation' AND e3.label = 'name' AND e1.src IN (SELECT dst FROM e WHERE label = 'supplier')"


@query(f"{_edges()} {_A} UNION {_B}")
def result_union(spark, sf_dir):
    a, b = _two_results(spark, sf_dir)
    return a.union(b).distinct()


@query(f"{_edges()} {_A} INTERSECT {_B}")
def result_intersect(spark, sf_dir):
    a, b = _two_results(spark, sf_dir)
    return a.intersect(b)


@query(f"{_edges()} {_A} EXCEPT {_B}")
def result_except(spark, sf_dir):
    a, b = _two_results(spark, sf_dir)
    return a.exceptAll(b)


@query("SELECT page_id, array_to_string(list_reverse(string_split(url, '/')), '/') AS backwards, string_split(url, '/')[-1] AS tail FROM pages")
def path_strings(spark, sf_dir):
    steps = F.split("url", "/")
    return load(spark, sf_dir, "pages").select("page_id", F.array_join(F.reverse(steps), "/").alias("backwards"), F.element_at(steps, -1).alias("tail"))


@query(f"{_edges()} SELECT label, row_number() OVER (ORDER BY label) AS label_id FROM (SELECT DISTINCT label FROM e)")
def label_dictionary(spark, sf_dir):
    names = _graph(spark, sf_dir).labels()
    table = spark.createDataFrame([({n: i for i, n in enumerate(names, 1)},)], "m map<string,long>")
    return table.select(F.explode("m").alias("label", "label_id"))


@query(f"""{_edges()}, a AS MATERIALIZED (SELECT src, dst FROM e WHERE label = 'nation'), b AS MATERIALIZED (SELECT src, dst FROM e WHERE label = 'supplier')
SELECT a.src AS top, a.dst AS middle, b.dst AS leaf FROM a JOIN b ON b.src = a.dst""")
def instance_structs(spark, sf_dir):
    """Two-step data paths as structs."""
    from lpindex.operators import index

    found = index.data_paths(_graph(spark, sf_dir), ("nation", "supplier"))
    path = F.struct(F.col("node_0").alias("top"), F.struct(F.col("node_1").alias("middle"), F.col("node_2").alias("leaf")).alias("rest"))
    return found.select(path.alias("p")).select("p.top", "p.rest.middle", "p.rest.leaf")


@query("""WITH q AS (SELECT page_id AS qid, string_split(url, '/') AS s FROM pages)
SELECT DISTINCT qid, array_to_string(s[i : j], '.') AS path FROM (SELECT qid, s, i, unnest(range(i, len(s) + 1)) AS j FROM (SELECT qid, s, unnest(range(1, len(s) + 1)) AS i FROM q))""")
def subpaths_lateral(spark, sf_dir):
    """Subpaths of each logged query by a lateral table function, the SQL surface of the miner."""
    from lpindex import sql

    sql.register(spark)
    load(spark, sf_dir, "pages").selectExpr("page_id AS qid", "split(url, '/') AS steps").createOrReplaceTempView("logged_queries")
    return spark.sql("SELECT q.qid, s.path FROM logged_queries q, LATERAL label_subpaths(q.steps) s")


@query()
def page_links_dom(spark, sf_dir):
    """(page_id, href) of all links."""
    from lpindex.sources import dom

    return dom.nodes(load(spark, sf_dir, "pages")).where("label = '@href'").select("page_id", F.col("value").alias("href"))


@query("""SELECT CAST(to_timestamp(floor(epoch(ts) / 604800) * 604800) AT TIME ZONE 'UTC' AS TIMESTAMP) AS window_start, event_type AS path, count(*) AS n FROM events GROUP BY ALL""")
def stream_support_by_window(spark, sf_dir):
    """The batch twin of the windowed support; queries of one label."""
    from lpindex.streaming import log

    rows = load(spark, sf_dir, "events").select(F.col("event_id").alias("qid"), "ts", F.array("event_type").alias("steps"))
    return log.support_by_window(rows).withColumn("window_start", F.col("window_start").cast("timestamp_ntz"))
