"""Registered queries of the engine and their DuckDB twins.

Queries return scalar columns; paths are dotted.  Oracles bring their own edges as a CTE and use chained joins or
recursion, none of the engine's classes or plans.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lpindex.functions import paths as fp
from lpindex.operators import baselines, cells, index, maintain, mine, workload
from lpindex.plans import evaluate, planner
from lpindex.sources import families, graph
from lpindex.sources.families import duckdb_edges, duckdb_values
from lpindex.storage import small

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

#: Required paths (beside all labels) that queries with a fixed index use.
FIXED = {
    "trade_tree_mixed": [("region", "nation", "name"), ("order_O", "item_N", "price"), ("building", "order_F"), ("supplier", "name"), ("item_R", "price")],
    "trade_graph": [("@buyer", "customer", "order"), ("order", "item", "@part", "part"), ("customer", "name"), ("nation", "name"), ("@seller", "supplier")],
}
#: After a change of the log.
SHIFTED = {"trade_graph": [("customer", "order", "item"), ("customer", "name"), ("@home", "nation"), ("@seller", "supplier", "name")]}
MIN_SUPS = ("0.002", "0.005", "0.01", "0.03", "0.05")
N_QUERIES = {"sf0.001": 500, "sf0.01": 1000, "sf0.1": 5000}
LOG = 1000


def query(oracle: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def closed(extra, labels) -> set:
    return {(x,) for x in labels} | {q for p in extra for q in fp.subpaths(p) if set(q) <= set(labels)}


def fixed_index(spark, sf_dir, family, extra=None) -> tuple[graph.Graph, index.PathIndex]:
    g = graph.load(spark, sf_dir, family)
    return g, index.build(g, closed(FIXED[family] if extra is None else extra, g.labels()))


def path_col(automaton: index.Automaton, column: str):
    """Dotted class paths, from a broadcast table of the classes."""
    names = {i: ".".join(p) for p, i in automaton.ids.items()}
    return F.element_at(F.create_map(*[x for i, n in names.items() for x in (F.lit(i), F.lit(n))]), F.col(column))


def edges_cte(family: str) -> str:
    return f"e AS MATERIALIZED ({duckdb_edges(family)})"


# --- graphs -------------------------------------------------------------------------------------------------------------


def _stats(family: str) -> Callable:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph.load(spark, sf_dir, family)
        ref = F.col("label").startswith("@")
        a = g.edges.agg(F.count(F.lit(1)).alias("edges"), F.countDistinct("label").alias("labels"), F.countDistinct(F.when(ref, F.col("label"))).alias("ref_labels"))
        return g.nodes().agg(F.count(F.lit(1)).alias("nodes")).join(a)

    return run


for _f in families.FAMILIES:
    QUERIES[f"graph_stats_{_f}"] = _stats(_f)
    if _f not in families.WEB:
        ORACLES[f"graph_stats_{_f}"] = f"""WITH {edges_cte(_f)}
SELECT (SELECT count(DISTINCT dst) + 1 FROM e WHERE dst <> 0) AS nodes, count(*) AS edges, count(DISTINCT label) AS labels, count(DISTINCT CASE WHEN label LIKE '@%' THEN label END) AS ref_labels FROM e"""


@query(f"WITH {edges_cte('trade_graph')} SELECT label, count(DISTINCT (src, dst)) AS n FROM e GROUP BY label")
def seed_extent_sizes(spark, sf_dir):
    built = index.seed(graph.load(spark, sf_dir, "trade_graph"))
    return built.extents.groupBy(F.col("last_label").alias("label")).agg(F.count(F.lit(1)).alias("n"))


@query(f"""WITH {edges_cte('trade_graph_mixed')}, i AS (SELECT DISTINCT dst, label FROM e UNION SELECT 0, 'xroot')
SELECT i.label AS from_label, e.label, count(*) AS n_edges FROM i JOIN e ON e.src = i.dst GROUP BY ALL""")
def seed_summary_edges(spark, sf_dir):
    built = index.seed(graph.load(spark, sf_dir, "trade_graph_mixed"))
    name = path_col(built.automaton, "from_class")
    return built.summary.select(F.when(F.col("from_class") == 0, "xroot").otherwise(name).alias("from_label"), "label", "n_edges")


@query(f"""WITH {edges_cte('trade_tree_mixed')}, l AS (SELECT DISTINCT src, label FROM e), i AS (SELECT DISTINCT dst, label FROM e)
SELECT DISTINCT i.label AS l1, l.label AS l2 FROM i JOIN l ON l.src = i.dst""")
def label_pairs(spark, sf_dir):
    return maintain.label_pairs(graph.load(spark, sf_dir, "trade_tree_mixed"))


TREE_PATHS = f"""{edges_cte('trade_tree_mixed')},
r AS (SELECT dst, label AS path, 1 AS d FROM e WHERE src = 0 UNION ALL SELECT e.dst, r.path || '.' || e.label, d + 1 FROM r JOIN e ON e.src = r.dst)"""


@query(f"WITH RECURSIVE {TREE_PATHS} SELECT path, count(*) AS n FROM r GROUP BY path")
def root_label_paths(spark, sf_dir):
    return workload.root_label_paths(graph.load(spark, sf_dir, "trade_tree_mixed"), 16)


@query()
def dom_label_paths(spark, sf_dir):
    return workload.root_label_paths(graph.load(spark, sf_dir, "web_tree"), None)


# --- mining ----------------------------------------------------------------------------------------------------------------

LOG_SQL = f"""{TREE_PATHS},
pool AS (SELECT path, row_number() OVER (ORDER BY path) - 1 AS at, count(*) OVER () AS n FROM (SELECT DISTINCT path FROM r)),
qn AS (SELECT CAST(range AS BIGINT) AS qid FROM range(0, {LOG * 5}, 5)),
drawn AS (SELECT qid, string_split(path, '.') AS s, (qid * 2654435761 + 2 * 40503) % 4294967296 AS h2, (qid * 2654435761 + 3 * 40503) % 4294967296 AS h3
  FROM qn JOIN pool ON pool.at = (qid * 2654435761 + 40503) % 4294967296 % pool.n),
started AS (SELECT qid, s, h3, h2 % len(s) AS a FROM drawn),
log AS (SELECT qid, s[a + 1 : a + 1 + h3 % (len(s) - a)] AS steps FROM started),
sub AS (
  SELECT DISTINCT qid, array_to_string(steps[i : j], '.') AS path, j - i + 1 AS k
  FROM (SELECT qid, steps, i, unnest(range(i, len(steps) + 1)) AS j FROM (SELECT qid, steps, unnest(range(1, len(steps) + 1)) AS i FROM log))),
counted AS (SELECT path, k, count(*) AS n FROM sub GROUP BY ALL)"""


def tree_log(spark, sf_dir) -> tuple[graph.Graph, DataFrame]:
    g = graph.load(spark, sf_dir, "trade_tree_mixed")
    return g, workload.family1_log(g, LOG * 5)


@query(f"WITH RECURSIVE {LOG_SQL} SELECT path, n AS n_queries FROM counted")
def subpath_support(spark, sf_dir):
    counts = mine.count_subpaths(tree_log(spark, sf_dir)[1])
    return counts.select(fp.dotted(F.col("path")).alias("path"), F.col("n").alias("n_queries"))


def _required(min_sup: str) -> Callable:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, log = tree_log(spark, sf_dir)
        rows = [(".".join(p), n, len(p) == 1) for p, n in mine.mine(log, min_sup, g.labels()).items()]
        return spark.createDataFrame(rows, "path string, n long, is_label boolean")

    return run


for _s in MIN_SUPS:
    QUERIES[f"required_paths_{_s.replace('.', '_')}"] = _required(_s)
    ORACLES[f"required_paths_{_s.replace('.', '_')}"] = f"""WITH RECURSIVE {LOG_SQL}
SELECT path, n, FALSE AS is_label FROM counted WHERE k > 1 AND n >= CAST({_s} AS DECIMAL(9, 6)) * (SELECT count(*) FROM log)
UNION ALL SELECT l.label, coalesce(n, 0), TRUE FROM (SELECT DISTINCT label FROM e) l LEFT JOIN counted ON path = l.label"""


@query(f"WITH RECURSIVE {LOG_SQL} SELECT path, n FROM counted WHERE n >= 0.01 * (SELECT count(*) FROM log)")
def levelwise_equals_naive(spark, sf_dir):
    return mine.levelwise(tree_log(spark, sf_dir)[1], "0.01").select(fp.dotted(F.col("path")).alias("path"), "n")


@query(f"""WITH RECURSIVE {LOG_SQL},
gaps AS (SELECT DISTINCT qid, array_to_string(list_filter(steps, lambda x, i: (m >> (i - 1)) & 1 = 1), '.') AS path FROM (SELECT qid, steps, unnest(range(1, CAST(1 << len(steps) AS BIGINT))) AS m FROM log))
SELECT path, count(*) AS n FROM gaps GROUP BY path HAVING count(*) >= 0.01 * (SELECT count(*) FROM log)""")
def gapped_mining(spark, sf_dir):
    """The contrast: a miner that allows gaps reports paths that no query has."""
    return mine.gapped(tree_log(spark, sf_dir)[1], 0.01).select(fp.dotted(F.col("path")).alias("path"), "n")


@query(f"WITH RECURSIVE {LOG_SQL} SELECT path, CAST(round(n * 1000000.0 / (SELECT count(*) FROM log)) AS BIGINT) AS millionths FROM counted WHERE k = 2")
def support_decimal(spark, sf_dir):
    log = tree_log(spark, sf_dir)[1]
    total = log.agg(F.count(F.lit(1)).alias("t"))
    exact = F.round(F.col("n").cast("decimal(18,0)") * 1000000 / F.col("t").cast("decimal(18,0)"), 0).cast("long")
    return mine.count_subpaths(log).where(F.size("path") == 2).join(F.broadcast(total)).select(fp.dotted(F.col("path")).alias("path"), exact.alias("millionths"))


# --- classes ----------------------------------------------------------------------------------------------------------------


def _members(family: str, extra) -> str:
    """The longer required paths as VALUES; every label is one too."""
    longer = sorted({q for p in extra for q in fp.subpaths(p) if len(q) > 1}, key=lambda p: (-len(p), p))
    return ", ".join(f"({len(p)}, '{'.'.join(p)}')" for p in longer)


def _class_sql(family: str, extra, tail: str) -> str:
    """(node, last labels) by recursion, K labels long; an edge's class is the longest member that its labels end in."""
    k = max(len(p) for p in extra)
    return f"""WITH RECURSIVE {edges_cte(family)}, m(len, path) AS (VALUES {_members(family, extra)}),
t(nid, s) AS (SELECT CAST(0 AS BIGINT), CAST([] AS VARCHAR[]) UNION SELECT e.dst, list_append(CASE WHEN len(t.s) >= {k} THEN t.s[2:] ELSE t.s END, e.label) FROM t JOIN e ON e.src = t.nid),
c AS (SELECT s, coalesce((SELECT max(len || ':' || path) FROM m WHERE len <= len(s) AND array_to_string(s[len(s) - m.len + 1:], '.') = path), '1:' || coalesce(s[-1], '')) AS long FROM (SELECT DISTINCT s FROM t)),
cls AS (SELECT s, substr(long, 3) AS class_path FROM c),
x AS (SELECT t.s AS from_s, e.label, list_append(CASE WHEN len(t.s) >= {k} THEN t.s[2:] ELSE t.s END, e.label) AS to_s, e.src, e.dst FROM t JOIN e ON e.src = t.nid),
y AS (SELECT a.class_path AS from_path, x.label, b.class_path AS to_path, src, dst FROM x JOIN cls a ON a.s = x.from_s JOIN cls b ON b.s = x.to_s)
{tail}"""


_EXTENT = "SELECT to_path AS class_path, count(*) AS n, CAST(sum(src % 1000003 * 7 + dst % 1000003) AS BIGINT) AS checksum FROM (SELECT DISTINCT to_path, src, dst FROM y) GROUP BY to_path"


def _extent_rows(built: index.PathIndex) -> DataFrame:
    if isinstance(built, index.CellIndex):
        found: dict[int, list[int]] = {}
        for classes, c in built.extent_counts(sums=True):
            for i in classes:
                x = found.setdefault(i, [0, 0])
                x[0], x[1] = x[0] + c.n, x[1] + c.sums[0]
        return built.spark.createDataFrame([(".".join(built.automaton.paths[i]), n, s) for i, (n, s) in found.items()], "class_path string, n long, checksum long")
    sums = F.sum(F.col("src") % 1000003 * 7 + F.col("dst") % 1000003).cast("long")
    sized = built.extents.groupBy("class_id").agg(F.count(F.lit(1)).alias("n"), sums.alias("checksum"))
    return sized.select(path_col(built.automaton, "class_id").alias("class_path"), "n", "checksum")


@query(_class_sql("trade_tree_mixed", FIXED["trade_tree_mixed"], _EXTENT))
def target_edge_sets_tree(spark, sf_dir):
    return _extent_rows(fixed_index(spark, sf_dir, "trade_tree_mixed")[1])


@query(_class_sql("trade_graph", FIXED["trade_graph"], _EXTENT))
def target_edge_sets_graph(spark, sf_dir):
    return _extent_rows(fixed_index(spark, sf_dir, "trade_graph")[1])


@query(_class_sql("trade_graph", FIXED["trade_graph"], "SELECT from_path, label, to_path, count(*) AS n FROM (SELECT DISTINCT from_path, label, to_path, src, dst FROM y) GROUP BY ALL"))
def adaptive_summary_edges(spark, sf_dir):
    built = fixed_index(spark, sf_dir, "trade_graph")[1]
    a = built.automaton
    return built.summary.select(path_col(a, "from_class").alias("from_path"), "label", path_col(a, "to_class").alias("to_path"), F.col("n_edges").alias("n"))


_SUMMARY = "SELECT from_path, label, to_path, count(*) AS n FROM (SELECT DISTINCT from_path, label, to_path, src, dst FROM y) GROUP BY ALL"


@query(_class_sql("trade_graph", SHIFTED["trade_graph"], _SUMMARY))
def incremental_summary_edges(spark, sf_dir):
    """Summary edges after an update: those of redone classes counted anew, the others as they were."""
    g, built = fixed_index(spark, sf_dir, "trade_graph")
    own = maintain.update(built, g, closed(SHIFTED["trade_graph"], g.labels()))[0]
    a = own.automaton
    return own.summary.select(path_col(a, "from_class").alias("from_path"), "label", path_col(a, "to_class").alias("to_path"), F.col("n_edges").alias("n"))


@query(_class_sql("trade_graph", SHIFTED["trade_graph"], _EXTENT))
def incremental_extents(spark, sf_dir):
    """The index of one required set, brought to another by an update: equal to a build from scratch."""
    g, built = fixed_index(spark, sf_dir, "trade_graph")
    return _extent_rows(maintain.update(built, g, closed(SHIFTED["trade_graph"], g.labels()))[0])


def _change_values() -> str:
    labels = sorted({x for extra in (FIXED["trade_graph"], SHIFTED["trade_graph"]) for p in extra for x in p})
    old, new = (closed(d["trade_graph"], labels) for d in (FIXED, SHIFTED))
    rows = lambda s: ", ".join(f"('{'.'.join(p)}')" for p in sorted(s))
    return f"""WITH o(p) AS (VALUES {rows(old)}), n(p) AS (VALUES {rows(new)}),
k AS (SELECT p FROM o INTERSECT SELECT p FROM n),
co AS (SELECT k.p, string_agg(o.p, ' ' ORDER BY o.p) AS c FROM k LEFT JOIN o ON ends_with(o.p, '.' || k.p) AND len(string_split(o.p, '.')) = len(string_split(k.p, '.')) + 1 GROUP BY k.p),
cn AS (SELECT k.p, string_agg(n.p, ' ' ORDER BY n.p) AS c FROM k LEFT JOIN n ON ends_with(n.p, '.' || k.p) AND len(string_split(n.p, '.')) = len(string_split(k.p, '.')) + 1 GROUP BY k.p)
SELECT p AS class_path, 'added' AS change FROM n WHERE p NOT IN (SELECT p FROM o) UNION ALL SELECT p, 'removed' FROM o WHERE p NOT IN (SELECT p FROM n)
UNION ALL SELECT co.p, 'changed' FROM co JOIN cn USING (p) WHERE co.c IS DISTINCT FROM cn.c"""


@query(_change_values())
def incremental_changed_classes(spark, sf_dir):
    g = graph.load(spark, sf_dir, "trade_graph")
    old, new = (closed(d["trade_graph"], g.labels()) for d in (FIXED, SHIFTED))
    rows = [(".".join(p), kind) for kind, s in zip(("added", "removed", "changed"), maintain.diff(old, new), strict=True) for p in s]
    return spark.createDataFrame(rows, "class_path string, change string")


@query(f"""WITH {edges_cte('trade_graph')}, m(path) AS (SELECT DISTINCT label FROM e UNION SELECT path FROM (VALUES {_members('trade_graph', FIXED['trade_graph'])}) v(len, path))
SELECT path, NOT EXISTS (SELECT 1 FROM m o WHERE ends_with(o.path, '.' || m.path)) AS is_maximal FROM m""")
def maximal_suffixes(spark, sf_dir):
    return index.class_table(fixed_index(spark, sf_dir, "trade_graph")[1]).select("path", "is_maximal")


@query(f"""WITH RECURSIVE {LOG_SQL}, m(len, path) AS (VALUES {_members('trade_tree_mixed', FIXED['trade_tree_mixed'])})
SELECT qid, coalesce((SELECT max(len || ':' || path) FROM m WHERE len <= len(steps) AND array_to_string(steps[len(steps) - m.len + 1:], '.') = path), '1:' || steps[-1])[3:] AS class_path FROM log""")
def lookup_bulk(spark, sf_dir):
    g, log = tree_log(spark, sf_dir)
    return index.lookup_col(log, index.Automaton(closed(FIXED["trade_tree_mixed"], g.labels()))).select("qid", "class_path")


@query("SELECT CAST(0 AS BIGINT) AS uncovered, CAST(0 AS BIGINT) AS false_pairs")
def soundness_violations(spark, sf_dir):
    """Data edges without a class, and label pairs of the summary that no data path has: none."""
    g, built = fixed_index(spark, sf_dir, "trade_graph")
    if isinstance(built, index.CellIndex):
        return spark.createDataFrame([maintain.violation_counts(built, g)], "uncovered long, false_pairs long")
    a, b = maintain.violations(built, g)
    return a.agg(F.count(F.lit(1)).alias("uncovered")).join(b.agg(F.count(F.lit(1)).alias("false_pairs")))


def chain_sql(family: str, path: fp.Path, anchored: bool = False, select: str = "SELECT DISTINCT {last}.dst AS nid") -> str:
    joins = " ".join(f"JOIN e e{i} ON e{i}.src = e{i - 1}.dst AND e{i}.label = '{x}'" for i, x in enumerate(path[1:], 2))
    return f"WITH {edges_cte(family)} {select.format(last=f'e{len(path)}')} FROM e e1 {joins} WHERE e1.label = '{path[0]}'" + (" AND e1.src = 0" if anchored else "")


@query(chain_sql("trade_graph", ("order", "item", "@part", "part"), select="SELECT DISTINCT {last}.src, {last}.dst"))
def edge_set_t(spark, sf_dir):
    return index.edge_set(graph.load(spark, sf_dir, "trade_graph"), ("order", "item", "@part", "part"))


_SAVING = """, plain AS (SELECT p.path, y.src, y.dst FROM (SELECT DISTINCT to_path AS path FROM y) p JOIN y ON ends_with('.' || y.to_path, '.' || p.path)),
kept AS (SELECT to_path AS path, count(*) AS target_edges FROM (SELECT DISTINCT to_path, src, dst FROM y) GROUP BY 1)
SELECT path, target_edges, plain_edges FROM kept JOIN (SELECT path, count(*) AS plain_edges FROM (SELECT DISTINCT path, src, dst FROM plain) GROUP BY 1) USING (path)"""


@query(_class_sql("trade_graph", FIXED["trade_graph"], "").rstrip() + _SAVING)
def storage_saving(spark, sf_dir):
    """For each class, the edges that are stored (its target edge set) against the plain edge set T(p), which repeats those of all longer classes."""
    built = fixed_index(spark, sf_dir, "trade_graph")[1]
    a = built.automaton
    within = [(i, j) for p, i in a.ids.items() if p for j in a.candidates(p)]
    if isinstance(built, index.CellIndex):
        owns: dict[int, list[int]] = {}
        for i, j in within:
            owns.setdefault(j, []).append(i)
        target, united = built.sizes(), {}
        for classes, c in built.extent_counts():
            for i in {i for j in classes for i in owns[j]}:
                united[i] = united.get(i, 0) + c.n
        return spark.createDataFrame([(".".join(a.paths[i]), n, united[i]) for i, n in target.items()], "path string, target_edges long, plain_edges long")
    rows = built.extents.select("class_id", "src", "dst")
    stored = rows.groupBy("class_id").agg(F.count(F.lit(1)).alias("target_edges"))
    united = rows.join(small([(j, i) for i, j in within], "class_id int, own int", spark), "class_id").select(F.col("own").alias("class_id"), "src", "dst").distinct()
    plain = united.groupBy("class_id").agg(F.count(F.lit(1)).alias("plain_edges"))
    return stored.join(plain, "class_id").select(path_col(a, "class_id").alias("path"), "target_edges", "plain_edges")


# --- queries ----------------------------------------------------------------------------------------------------------------


def _chain(name: str, path: fp.Path, anchored: bool = False, family: str = "trade_graph") -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return evaluate.chain(fixed_index(spark, sf_dir, family)[1], path, anchored)

    QUERIES[name], ORACLES[name] = run, chain_sql(family, path, anchored)


_chain("family1_hit", ("@buyer", "customer", "order"))
_chain("family1_join", ("order", "item", "price"))
_chain("family1_deref", ("item", "@seller", "supplier", "@home", "nation", "name"))
_chain("family1_anchored", ("region", "nation", "customer", "order"), True)


def instances_sql(family: str, path: fp.Path) -> str:
    """Each step's edges first, so that the joins are over few rows."""
    steps = ", ".join(f"s{i} AS MATERIALIZED (SELECT src, dst FROM e WHERE label = '{x}')" for i, x in enumerate(path, 1))
    nodes = ", ".join(f"s{i}.dst AS node_{i}" for i in range(1, len(path) + 1))
    return f"WITH {edges_cte(family)}, {steps} SELECT s1.src AS node_0, {nodes} FROM s1 " + " ".join(f"JOIN s{i} ON s{i}.src = s{i - 1}.dst" for i in range(2, len(path) + 1))


@query(instances_sql("trade_graph", ("region", "nation", "supplier", "name")))
def family1_paths(spark, sf_dir):
    return evaluate.instances(fixed_index(spark, sf_dir, "trade_graph")[1], ("region", "nation", "supplier", "name"))


def adaptive(spark, sf_dir, family: str, n: int, min_sup="0.005", depth: int = 8, sums: bool = False):
    """A graph, its query pool, the family-1 queries, and the index that a fifth of them leads to; ``sums``: answers will take sums over ids, so they are counted at once."""
    g = graph.load(spark, sf_dir, family)
    if sums and cells.on_paths(g):
        _ = cells.path_cells(g).summed
    names = workload.pool(workload.root_label_paths(g, depth))
    queries = workload.family1(names, n)
    log = spark.createDataFrame([(q, list(p)) for q, p in queries if q % 5 == 0], "qid long, steps array<string>")
    required = mine.mine(log, min_sup, g.labels())
    return g, names, queries, index.build(g, required, required)


_ALL = f"""WITH RECURSIVE {TREE_PATHS},
pool AS (SELECT path, row_number() OVER (ORDER BY path) - 1 AS at, count(*) OVER () AS n FROM (SELECT DISTINCT path FROM r)),
drawn AS (SELECT CAST(range AS BIGINT) AS qid, string_split(path, '.') AS s, (range * 2654435761 + 2 * 40503) % 4294967296 AS h2, (range * 2654435761 + 3 * 40503) % 4294967296 AS h3
  FROM range(0, 500) JOIN pool ON pool.at = (range * 2654435761 + 40503) % 4294967296 % pool.n),
q AS (SELECT qid, array_to_string(s[h2 % len(s) + 1 : h2 % len(s) + 1 + h3 % (len(s) - h2 % len(s))], '.') AS path FROM drawn),
p AS (SELECT path, len(string_split(path, '.')) AS k FROM (SELECT DISTINCT path FROM q)),
hit AS (SELECT p.path, r.dst FROM r JOIN p ON '.' || p.path = right('.' || r.path, length(p.path) + 1)),
c AS (SELECT path, count(*) AS n, sum(dst % 1000003) AS s FROM hit GROUP BY path)
SELECT qid, CAST(coalesce(n, 0) AS BIGINT) AS n_results, CAST(coalesce(s, 0) AS BIGINT) AS checksum FROM q LEFT JOIN c USING (path)"""


@query(_ALL)
def family1_all(spark, sf_dir):
    """500 queries at once, on the index that a fifth of them leads to."""
    _, _, queries, built = adaptive(spark, sf_dir, "trade_tree_mixed", 500, sums=True)
    return evaluate.batch_counts(built, queries)


@query(_ALL)
def family1_dps_all(spark, sf_dir):
    """The same 500 queries on the determinized summary."""
    g = graph.load(spark, sf_dir, "trade_tree_mixed")
    names = workload.pool(workload.root_label_paths(g, 8))
    return baselines.determinize(g).chain_counts(workload.family1(names, 500))


_DRAW = "(range * 2654435761 + {s} * 40503) % 4294967296"
_FAMILY2 = f"""WITH RECURSIVE {TREE_PATHS},
pool AS (SELECT string_split(path, '.') AS s, row_number() OVER (ORDER BY path) - 1 AS nr, count(*) OVER () AS n FROM (SELECT DISTINCT path FROM r WHERE contains(path, '.'))),
pairs AS (SELECT nr, s[i] AS a, s[j] AS b, row_number() OVER (PARTITION BY nr ORDER BY i, j) - 1 AS k, count(*) OVER (PARTITION BY nr) AS m
  FROM (SELECT nr, s, i, unnest(range(i + 1, len(s) + 1)) AS j FROM (SELECT nr, s, unnest(range(1, len(s) + 1)) AS i FROM pool)) WHERE s[i] <> s[j]),
q AS (SELECT CAST(range AS BIGINT) AS qid, a, b FROM range(0, 500) JOIN (SELECT DISTINCT n FROM pool) ON true JOIN pairs ON pairs.nr = {_DRAW.format(s=4)} % n AND pairs.k = {_DRAW.format(s=5)} % m),
own AS (SELECT dst, string_split(path, '.') AS s FROM r),
c AS (SELECT a, b, count(DISTINCT dst) AS n, sum(dst % 1000003) AS t FROM (SELECT DISTINCT a, b FROM q) JOIN own ON s[-1] = b AND list_contains(s[1 : len(s) - 1], a) GROUP BY ALL)
SELECT qid, CAST(coalesce(n, 0) AS BIGINT) AS n_results, CAST(coalesce(t, 0) AS BIGINT) AS checksum FROM q LEFT JOIN c USING (a, b)"""


@query(_FAMILY2)
def family2_all(spark, sf_dir):
    """500 queries of two labels, rewritten on the summary of the index that family 1 led to and answered as one batch."""
    _, names, _, built = adaptive(spark, sf_dir, "trade_tree_mixed", 500, sums=True)
    return evaluate.descendant_counts(built, workload.family2(names, 500))


@query(_FAMILY2)
def family2_dps(spark, sf_dir):
    """The same queries, each by a walk over the determinized summary."""
    g = graph.load(spark, sf_dir, "trade_tree_mixed")
    names = workload.pool(workload.root_label_paths(g, 8))
    return baselines.determinize(g).descendant_counts(workload.family2(names, 500))


#: Leaves whose values are written alike by every engine.
LEAVES = ["name", "segment", "brand", "status", "priority", "returned"]
_FAMILY3 = f"""WITH RECURSIVE {TREE_PATHS}, v AS ({duckdb_values('trade_tree_mixed')}),
held AS (SELECT nid, path, value FROM v JOIN r ON r.dst = nid WHERE value IS NOT NULL AND v.label IN ({', '.join(repr(x) for x in LEAVES)})),
drawn AS (SELECT row_number() OVER (ORDER BY (nid % 1000003 * 2654435761 + 8 * 40503) % 4294967296, nid) - 1 AS range, string_split(path, '.') AS s, value FROM held),
q AS (SELECT CAST(range AS BIGINT) AS qid, '.' || array_to_string(s[{_DRAW.format(s=7)} % len(s) + 1 :], '.') AS tail, value FROM drawn WHERE range < 1000),
c AS (SELECT tail, value, count(DISTINCT nid) AS n, sum(nid % 1000003) AS t FROM (SELECT DISTINCT tail, value FROM q) JOIN (SELECT nid, '.' || path AS path, value FROM v JOIN r ON r.dst = nid) USING (value) WHERE ends_with(path, tail) GROUP BY ALL)
SELECT qid, CAST(n AS BIGINT) AS n_results, CAST(t AS BIGINT) AS checksum FROM q JOIN c USING (tail, value)"""


@query(_FAMILY3)
def family3_all(spark, sf_dir):
    """1,000 queries for a path and a text, as one batch on the index that family 1 led to."""
    g, _, _, built = adaptive(spark, sf_dir, "trade_tree_mixed", 500)
    return evaluate.value_counts(built, g.values, workload.family3(g, 1000, leaves=LEAVES))


@query(_FAMILY3)
def family3_dps(spark, sf_dir):
    g = graph.load(spark, sf_dir, "trade_tree_mixed")
    return baselines.determinize(g).value_counts(g.values, workload.family3(g, 1000, leaves=LEAVES))


def below_sql(family: str, a: str, b: str) -> str:
    return f"""WITH RECURSIVE {edges_cte(family)}, w(nid) AS (SELECT dst FROM e WHERE label = '{a}' UNION SELECT e.dst FROM w JOIN e ON e.src = w.nid AND e.kind = 'child')
SELECT DISTINCT e.dst AS nid FROM w JOIN e ON e.src = w.nid WHERE e.kind = 'child' AND e.label = '{b}'"""


def _descendant(name: str, family: str, a: str, b: str, mode: str) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return evaluate.descendant(index.seed(graph.load(spark, sf_dir, family)), a, b, mode)

    QUERIES[name], ORACLES[name] = run, below_sql(family, a, b)


_descendant("family2_rewrite", "trade_tree_mixed", "nation", "price", "rewrite")
_descendant("family2_reach", "trade_graph", "customer", "price", "reach")
_descendant("family2_auto", "forum", "source", "toxic", "auto")
_descendant("family2_empty", "trade_graph_mid", "item_R", "name", "auto")


@query()
def family2_recursive_tags(spark, sf_dir):
    """``//p//b`` on pages with nested tags: the summary has a cycle, so the extents are walked."""
    return evaluate.descendant(index.seed(graph.load(spark, sf_dir, "web_tree")), "p", "b", "auto")


@query(f"""WITH RECURSIVE {TREE_PATHS} SELECT DISTINCT regexp_extract('.' || path, '\\.(nation\\..*|nation)$', 1) AS path FROM r WHERE contains('.' || path, '.nation.') AND ends_with(path, '.price')""")
def family2_paths(spark, sf_dir):
    """The label paths that ``//nation//price`` becomes."""
    found = planner.rewrite(index.seed(graph.load(spark, sf_dir, "trade_tree_mixed")), "nation", "price")
    return spark.createDataFrame([(".".join(p),) for p in found], "path string")


def _value(name: str, path: fp.Path, value: str) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, built = fixed_index(spark, sf_dir, "trade_graph")
        return evaluate.by_value(built, g.values_at(path[-1]), path, value)

    sql = chain_sql("trade_graph", path)
    QUERIES[name], ORACLES[name] = run, f"SELECT nid FROM ({sql}) WHERE nid IN (SELECT nid FROM ({duckdb_values('trade_graph')}) WHERE value = '{value}')"


_value("family3_result", ("customer", "order", "priority"), "1-URGENT")
_value("family3_hit", ("nation", "name"), "NATION_7")
_value("family3_deref", ("item", "@part", "part", "brand"), "Brand#1")


@query(f"SELECT nid, row_number() OVER (ORDER BY nid % 16, nid // 16) AS pos FROM ({chain_sql('trade_graph', ('order', 'item'))}) ORDER BY pos LIMIT 100")
def document_order_page(spark, sf_dir):
    """The first 100 results in document order, a report of that size."""
    from pyspark.sql import Window

    page = evaluate.page(fixed_index(spark, sf_dir, "trade_graph")[1], ("order", "item"), 100)
    w = Window.orderBy(F.pmod("nid", F.lit(16)), F.shiftrightunsigned("nid", 4))  # over 100 rows
    return page.select("nid", F.row_number().over(w).cast("long").alias("pos"))


# --- comparators -------------------------------------------------------------------------------------------------------------


@query(f"WITH RECURSIVE {TREE_PATHS} SELECT n AS extent_size, count(*) AS states FROM (SELECT path, count(*) AS n FROM r GROUP BY path UNION ALL SELECT '', 1) GROUP BY n")
def dps_tree_states(spark, sf_dir):
    """On a tree, a state of the determinized summary is a root label path."""
    dps = baselines.determinize(graph.load(spark, sf_dir, "trade_tree_mixed"))
    return dps.members.groupBy("state_id").agg(F.count(F.lit(1)).alias("extent_size")).groupBy("extent_size").agg(F.count(F.lit(1)).alias("states"))


@query(f"WITH RECURSIVE {TREE_PATHS} SELECT n AS block_size, count(*) AS blocks FROM (SELECT path, count(*) AS n FROM r GROUP BY path UNION ALL SELECT '', 1) GROUP BY n")
def bps_tree_blocks(spark, sf_dir):
    bps = baselines.bisimulation(graph.load(spark, sf_dir, "trade_tree_mixed"))
    return bps.members.groupBy("state_id").agg(F.count(F.lit(1)).alias("block_size")).groupBy("block_size").agg(F.count(F.lit(1)).alias("blocks"))


@query()
def dps_graph_states(spark, sf_dir):
    dps = baselines.determinize(graph.load(spark, sf_dir, "trade_graph"))
    return spark.createDataFrame([(dps.states, len(dps.edges))], "n_states long, n_edges long")


def _comparator(name: str, build: Callable) -> None:
    path = ("order", "item", "price")

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return build(graph.load(spark, sf_dir, "trade_graph"), path)

    QUERIES[name], ORACLES[name] = run, chain_sql("trade_graph", path)


_comparator("family1_dps", lambda g, p: baselines.determinize(g).chain(p))
_comparator("family1_bps", lambda g, p: baselines.bisimulation(g).chain(p))
_comparator("family1_seed", lambda g, p: evaluate.chain(index.seed(g), p))
_comparator("family1_traverse", baselines.traverse)


@query(below_sql("trade_graph", "customer", "price"))
def family2_traverse(spark, sf_dir):
    return baselines.traverse_descendant(graph.load(spark, sf_dir, "trade_graph"), "customer", "price")


@query(f"SELECT nid FROM ({chain_sql('trade_tree', ('region', 'nation', 'name'), True)}) WHERE nid IN (SELECT nid FROM ({duckdb_values('trade_tree')}) WHERE value = 'NATION_7')")
def pvt_seek(spark, sf_dir):
    return baselines.PathValueTrie(graph.load(spark, sf_dir, "trade_tree")).seek(("region", "nation", "name"), "NATION_7")


@query(f"SELECT nid FROM ({chain_sql('trade_tree', ('order', 'priority'))}) WHERE nid IN (SELECT nid FROM ({duckdb_values('trade_tree')}) WHERE value = '2-HIGH')")
def pvt_partial(spark, sf_dir):
    return baselines.PathValueTrie(graph.load(spark, sf_dir, "trade_tree")).scan(("order", "priority"), "2-HIGH")


#: Searches for the end of a path and a text, by the path-value trie.
PARTIAL = [(("order", "priority"), "2-HIGH"), (("nation", "name"), "NATION_7"), (("item", "returned"), "R"), (("part", "name"), "no such part")]


def _partial_sql() -> str:
    hits = " UNION ALL ".join(f"SELECT '{'.'.join(p)}' AS path, '{v}' AS value, (SELECT count(*) FROM held WHERE ends_with('.' || path, '.{'.'.join(p)}') AND value = '{v}') AS hits" for p, v in PARTIAL)
    return f"""WITH RECURSIVE {edges_cte('trade_tree')}, r AS (SELECT dst, label AS path, 1 AS d FROM e WHERE src = 0 UNION ALL SELECT e.dst, r.path || '.' || e.label, d + 1 FROM r JOIN e ON e.src = r.dst),
held AS MATERIALIZED (SELECT nid, path, value, d FROM ({duckdb_values('trade_tree')}) v JOIN r ON r.dst = v.nid WHERE value IS NOT NULL AND v.label NOT IN ('balance', 'price', 'total', 'quantity', 'discount', 'date'))
SELECT path, value, hits, CAST(0 AS BIGINT) AS missed, TRUE AS verified_all FROM ({hits})"""


@query(_partial_sql())
def pvt_candidates(spark, sf_dir):
    """Partial matches by the path-value trie: true hits, hits that are no candidate of the lossy skeletons (none), and whether verification left exactly the hits."""
    trie = baselines.PathValueTrie(graph.load(spark, sf_dir, "trade_tree"))
    rows = []
    for path, value in PARTIAL:
        cost, found = trie.cost(path, value), trie.scan(path, value).count()
        plain = trie.keys.where(F.col("marks").endswith(trie._encode(path)) & (F.col("value") == value)).count()
        rows.append((".".join(path), value, found, plain - cost["hits"], found == cost["hits"] and cost["candidates"] >= cost["hits"]))
    return spark.createDataFrame(rows, "path string, value string, hits long, missed long, verified_all boolean")


def structure(spark, sf_dir, family: str, n: int = 500, cap: int = 20_000, depth: int = 8) -> DataFrame:
    """Nodes and edges of the summaries, by method and threshold; a determinized summary beyond the cap counts as none."""
    g = graph.load(spark, sf_dir, family)
    log = spark.createDataFrame([(q, list(p)) for q, p in workload.family1(workload.pool(workload.root_label_paths(g, depth)), n) if q % 5 == 0], "qid long, steps array<string>")
    counts, total, labels = mine.count_subpaths(log), log.count(), g.labels()
    rows = []
    for name, required in [("seed", [(x,) for x in labels]), *[(s, mine.required_paths(counts, total, s, labels)) for s in MIN_SUPS]]:
        made = index.summary_of(g, required)
        rows.append((name, len({x for f, _, t, _ in made for x in (f, t)}), len(made), len(required)))
    try:
        dps = baselines.determinize(g, cap)
        rows.append(("determinized", dps.states, len(dps.edges), None))
    except baselines.SummaryTooLarge:
        rows.append(("determinized", None, None, None))
    return spark.createDataFrame(rows, "method string, nodes long, edges long, required long")


def _structure(family: str) -> Callable:
    return lambda spark, sf_dir: structure(spark, sf_dir, family)


#: The families whose determinized summary is within its cap at every given size.
for _f in ("trade_tree", "trade_tree_mixed", "forum", "web_tree"):
    QUERIES[f"structure_{_f}"] = _structure(_f)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Family 1 over the most irregular family: for each query its plan's classes and joins, and its number of results."""
    g, _, queries, built = adaptive(spark, sf_dir, "trade_graph_mixed", 500, depth=5)
    plans = [(q, "//" + "/".join(p), (c := planner.plan(built.automaton, p)).classes, max(c.joins, 0)) for q, p in queries]
    table = spark.createDataFrame(plans, "qid long, query string, classes int, joins int")
    return table.join(evaluate.batch_counts(built, queries).select("qid", "n_results"), "qid")


from lpindex import generic  # noqa: E402,F401  registers the operator queries
