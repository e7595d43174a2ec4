"""Declarative descriptions of the graph families over the given tables.

A family is a list of edge rules, each one projection of a table or of a small subquery: source id, label,
target id, kind and condition, in expressions that every SQL engine reads.  Ids are arithmetic on
row keys, ((key * 32) + slot) * 16 + code, so that no global numbering is needed.
"""

from __future__ import annotations

from dataclasses import dataclass

#: Fixed codes of node kinds.
CODE = {"region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "orders": 6, "lineitem": 7, "turn": 8, "source": 9, "document": 10, "event": 11, "user": 12, "web": 13, "topic": 14}
TREE = ("trade_tree", "trade_tree_mixed")
TRADE = (*TREE, "trade_graph", "trade_graph_mid", "trade_graph_mixed")
WEB = ("web_tree", "web_graph")
FAMILIES = (*TRADE, "forum", *WEB)
#: Families without reference edges.
TREES = (*TREE, "web_tree")

#: lineitem has no key: rows that share (order, line) are numbered within it.
LINEITEM = """(SELECT *, (CAST(l_orderkey AS BIGINT) * 8 + l_linenumber) * 64 + row_number() OVER (PARTITION BY l_orderkey, l_linenumber
 ORDER BY l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) - 1 AS rk FROM lineitem)"""
TURNS = "(SELECT *, lag(role) OVER (PARTITION BY conv_id ORDER BY turn) AS before_role, lag(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS before_turn FROM conversations)"
EVENTS = """(SELECT *, max(CASE WHEN event_type = 'view' THEN rank_of END) OVER (PARTITION BY user_id ORDER BY rank_of ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS view_rank
 FROM (SELECT event_id, user_id, event_type, value, {k} AS k, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS rank_of FROM events))"""


@dataclass(frozen=True)
class Rule:
    table: str
    src: str
    label: str
    dst: str
    kind: str = "child"
    where: str = "true"
    value: str | None = None


def nid(key: str, slot: int, kind: str) -> str:
    return f"((CAST({key} AS BIGINT) * 32) + {slot}) * 16 + {CODE[kind]}"


def _leaves(table: str, key: str, kind: str, columns: list[tuple[str, str, str]]) -> list[Rule]:
    return [Rule(table, nid(key, 0, kind), f"'{label}'", nid(key, i, kind), "child", where, value) for i, (label, value, where) in enumerate(columns, 1)]


def trade(mixed: bool, home: bool, refs: bool) -> list[Rule]:
    customer = "lower(c_mktsegment)" if mixed else "'customer'"
    part = "lower(p_type)" if mixed else "'part'"
    order = "'order_' || o_orderstatus" if mixed else "'order'"
    item = "'item_' || l_returnflag" if mixed else "'item'"
    rules = [
        Rule("region", "CAST(0 AS BIGINT)", "'region'", nid("r_regionkey", 0, "region")),
        Rule("nation", nid("n_regionkey", 0, "region"), "'nation'", nid("n_nationkey", 0, "nation")),
        Rule("customer", nid("c_nationkey", 0, "nation"), customer, nid("c_custkey", 0, "customer")),
        Rule("supplier", nid("s_nationkey", 0, "nation"), "'supplier'", nid("s_suppkey", 0, "supplier")),
        Rule("part", "CAST(0 AS BIGINT)", part, nid("p_partkey", 0, "part")),
        Rule("orders", nid("o_custkey", 0, "customer"), order, nid("o_orderkey", 0, "orders")),
        Rule(LINEITEM, nid("l_orderkey", 0, "orders"), item, nid("rk", 0, "lineitem")),
        *_leaves("region", "r_regionkey", "region", [("name", "r_name", "true")]),
        *_leaves("nation", "n_nationkey", "nation", [("name", "n_name", "true")]),
        *_leaves("customer", "c_custkey", "customer", [("name", "c_name", "true"), ("segment", "c_mktsegment", "true"), ("balance", "c_acctbal", "true")]),
        *_leaves("supplier", "s_suppkey", "supplier", [("name", "s_name", "true"), ("balance", "s_acctbal", "true")]),
        *_leaves("part", "p_partkey", "part", [("name", "p_name", "true"), ("brand", "p_brand", "true"), ("size", "p_size", "true"), ("price", "p_retailprice", "true")]),
        *_leaves("orders", "o_orderkey", "orders", [("status", "o_orderstatus", "true"), ("total", "o_totalprice", "true"), ("date", "o_orderdate", "true"), ("priority", "o_orderpriority", "o_orderpriority IN ('1-URGENT', '2-HIGH')")]),
        *_leaves(LINEITEM, "rk", "lineitem", [("quantity", "l_quantity", "true"), ("price", "l_extendedprice", "true"), ("discount", "l_discount", "l_discount > 0"), ("returned", "l_returnflag", "l_returnflag = 'R'")]),
    ]

    def reference(table: str, key: str, kind: str, slot: int, name: str, tag: str, target: str) -> list[Rule]:
        own = nid(key, slot, kind)
        return [Rule(table, nid(key, 0, kind), f"'@{name}'", own, "attr"), Rule(table, own, tag, target, "ref")]

    if home:
        rules += reference("customer", "c_custkey", "customer", 16, "home", "'nation'", nid("c_nationkey", 0, "nation"))
        rules += reference("supplier", "s_suppkey", "supplier", 16, "home", "'nation'", nid("s_nationkey", 0, "nation"))
    if refs:
        orders = "(SELECT o_orderkey, o_custkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey)" if mixed else "orders"
        items = LINEITEM.replace("FROM lineitem)", "FROM lineitem JOIN part ON l_partkey = p_partkey)") if mixed else LINEITEM
        rules += reference(orders, "o_orderkey", "orders", 16, "buyer", customer, nid("o_custkey", 0, "customer"))
        rules += reference(items, "rk", "lineitem", 16, "part", part, nid("l_partkey", 0, "part"))
        rules += reference(LINEITEM, "rk", "lineitem", 17, "seller", "'supplier'", nid("l_suppkey", 0, "supplier"))
    return rules


def forum(k_of_props: str) -> list[Rule]:
    events = EVENTS.format(k=k_of_props)
    viewed = f"(SELECT p.event_id AS event_id, v.event_id AS view_id FROM {events} p JOIN {events} v ON p.user_id = v.user_id AND p.view_rank = v.rank_of WHERE p.event_type = 'purchase')"
    turn = nid("conv_id * 1024 + turn + 1", 0, "turn")
    reply = nid("conv_id * 1024 + turn + 1", 16, "turn")
    conversation = nid("conv_id * 1024", 0, "turn")
    source = nid("CAST(substr(source, 4) AS BIGINT)", 0, "source")
    about = f"(SELECT e.* FROM {events} e JOIN documents d ON e.k = d.doc_id WHERE event_type = 'view')"
    doc = nid("doc_id", 0, "document")
    return [
        Rule("(SELECT DISTINCT conv_id FROM conversations)", "CAST(0 AS BIGINT)", "'conversation'", conversation),
        Rule("conversations", conversation, "role", turn),
        Rule("conversations", turn, "'text'", nid("conv_id * 1024 + turn + 1", 1, "turn"), value="text"),
        Rule(TURNS, turn, "'@reply'", reply, "attr", "before_turn IS NOT NULL"),
        Rule(TURNS, reply, "before_role", nid("conv_id * 1024 + before_turn + 1", 0, "turn"), "ref", "before_turn IS NOT NULL"),
        Rule("(SELECT DISTINCT source FROM documents)", "CAST(0 AS BIGINT)", "'source'", source),
        Rule("documents", source, "'document'", doc),
        *_leaves("documents", "doc_id", "document", [("lang", "lang", "true"), ("text", "text", "true"), ("length", "n_chars", "true")]),
        Rule("labels", doc, "'label'", nid("doc_id", 8, "document")),
        Rule("labels", nid("doc_id", 8, "document"), "'quality'", nid("doc_id", 9, "document"), value="quality"),
        Rule("labels", nid("doc_id", 8, "document"), "'toxic'", nid("doc_id", 10, "document"), value="toxic"),
        Rule("(SELECT DISTINCT user_id FROM events)", "CAST(0 AS BIGINT)", "'user'", nid("user_id", 0, "user")),
        Rule("events", nid("user_id", 0, "user"), "event_type", nid("event_id", 0, "event")),
        Rule("events", nid("event_id", 0, "event"), "'value'", nid("event_id", 1, "event"), value="value"),
        Rule(events, nid("event_id", 0, "event"), "'k'", nid("event_id", 2, "event"), value="k"),
        Rule(viewed, nid("event_id", 0, "event"), "'@viewed'", nid("event_id", 16, "event"), "attr"),
        Rule(viewed, nid("event_id", 16, "event"), "'view'", nid("view_id", 0, "event"), "ref"),
        Rule(about, nid("event_id", 0, "event"), "'@about'", nid("event_id", 16, "event"), "attr"),
        Rule(about, nid("event_id", 16, "event"), "'document'", nid("k", 0, "document"), "ref"),
    ]


def rules_of(family: str, k_of_props: str) -> list[Rule]:
    """The edge rules of a family other than the web ones."""
    if family == "forum":
        return forum(k_of_props)
    if family not in TRADE:
        raise ValueError(f"no family {family!r} of rules: {', '.join(FAMILIES)}")
    mixed = family in ("trade_tree_mixed", "trade_graph_mid", "trade_graph_mixed")
    return trade(mixed, family in ("trade_graph", "trade_graph_mixed"), family not in TREE)


def duckdb_edges(family: str) -> str:
    """``src, label, dst, kind`` of a family as DuckDB SQL."""
    rules = rules_of(family, "CAST(json_extract(props, '$.k') AS BIGINT)")
    return " UNION ALL ".join(f"SELECT {r.src} AS src, {r.label} AS label, {r.dst} AS dst, '{r.kind}' AS kind FROM {r.table} WHERE {r.where}" for r in rules)


def duckdb_values(family: str) -> str:
    rules = rules_of(family, "CAST(json_extract(props, '$.k') AS BIGINT)")
    return " UNION ALL ".join(f"SELECT {r.dst} AS nid, {r.label} AS label, CAST({r.value} AS VARCHAR) AS value FROM {r.table} WHERE {r.where}" for r in rules if r.value)
