"""DuckDB SQL of the graphs and of path queries, written from the query itself, never from a rewriting."""

from __future__ import annotations

from ..lang.automata import Nfa
from ..sources.graphs import KIND, SCALE


def n(kind: str, key: str) -> str:
    return f"({KIND[kind] * SCALE} + {key})::BIGINT"


def s(kind: str, value: str) -> str:
    return f"(-1 - ('0x' || substr(md5('{kind}:' || {value}), 1, 15))::BIGINT)"


EDGES = {
    "commerce": " UNION ".join(
        [
            f"SELECT {n('customer', 'o_custkey')} AS src, 'placed' AS label, {n('order', 'o_orderkey')} AS dst FROM orders",
            f"SELECT {n('order', 'o_orderkey')}, 'then_' || o_orderstatus, {n('order', 'nxt')} FROM (SELECT *, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS nxt FROM orders) WHERE nxt IS NOT NULL",
            f"SELECT {n('order', 'l_orderkey')}, 'item_' || l_returnflag, {n('part', 'l_partkey')} FROM lineitem",
            f"SELECT {n('part', 'l_partkey')}, 'supplied_by', {n('supplier', 'l_suppkey')} FROM lineitem",
            f"SELECT {n('customer', 'c_custkey')}, 'cust_in', {n('nation', 'c_nationkey')} FROM customer",
            f"SELECT {n('supplier', 's_suppkey')}, 'supp_in', {n('nation', 's_nationkey')} FROM supplier",
            f"SELECT {n('nation', 'n_nationkey')}, 'in_region', {n('region', 'n_regionkey')} FROM nation",
        ]
    ),
    "event_chain": f"SELECT {n('event', 'event_id')} AS src, event_type AS label, {n('event', 'nxt')} AS dst FROM (SELECT *, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL",
    "user_hop": f"SELECT DISTINCT {n('user', 'user_id')} AS src, event_type AS label, {n('user', 'nxt')} AS dst FROM (SELECT *, lead(user_id) OVER (ORDER BY event_id) AS nxt FROM events WHERE value >= 150) WHERE nxt IS NOT NULL",
    "conversation": f"SELECT {n('turn', 'conv_id * 1000 + turn')} AS src, role AS label, {n('turn', 'conv_id * 1000 + nxt')} AS dst FROM (SELECT *, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) WHERE nxt IS NOT NULL",
}
_LINK = f"SELECT DISTINCT {n('page', 'page_id')} AS src, 'link' AS label, {s('anchor', 'href')} AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS href FROM pages)"
_HOST = f"SELECT {n('page', 'page_id')}, 'host', {s('host', 'h')} FROM (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS h FROM pages) WHERE h <> ''"
EDGES["web"] = f"SELECT src, label, dst FROM ({_LINK} UNION {_HOST}) UNION SELECT dst, '^' || label, src FROM ({_LINK} UNION {_HOST})"
EDGES["document"] = " UNION ".join(
    [
        f"SELECT {n('document', 'doc_id')} AS src, 'src' AS label, {s('source', 'source')} AS dst FROM documents WHERE source IS NOT NULL",
        f"SELECT {n('document', 'doc_id')}, 'lang', {s('lang', 'lang')} FROM documents WHERE lang IS NOT NULL",
        *(f"SELECT {n('document', 'doc_id')}, '{name}', {s('mark', repr(name))} FROM labels WHERE {test}" for name, test in (("good", "quality = 1"), ("bad", "quality = 0"), ("toxic", "toxic = 1"))),
    ]
)


def values(rows) -> str:
    return ", ".join("(" + ", ".join(f"'{x}'" if isinstance(x, str) else str(x) for x in r) + ")" for r in rows)


def reach_ctes(nfa: Nfa, edges: str = "edges", name: str = "") -> str:
    """CTEs trans, nodes and reach (origin, node, state) of an automaton."""
    nfa = nfa.single_start().trim()
    rows = sorted(nfa.triples()) or [(0, "none", 0)]
    return (
        f"trans{name}(p, label, q) AS (VALUES {values(rows)}), "
        f"nodes{name} AS (SELECT src AS node FROM {edges} UNION SELECT dst FROM {edges}), "
        f"reach{name}(origin, node, state) AS (SELECT node, node, {min(nfa.starts)} FROM nodes{name} "
        f"UNION SELECT r.origin, e.dst, t.q FROM reach{name} r JOIN trans{name} t ON t.p = r.state JOIN {edges} e ON e.src = r.node AND e.label = t.label)"
    )


def final_test(nfa: Nfa) -> str:
    nfa = nfa.single_start().trim()
    return f"state IN ({', '.join(map(str, sorted(nfa.finals)))})" if nfa.finals else "false"


def paths(graph: str, nfa: Nfa) -> str:
    """All pairs of a path query on a graph."""
    return f"WITH RECURSIVE edges AS MATERIALIZED ({EDGES[graph]}), {reach_ctes(nfa)} SELECT DISTINCT origin AS src, node AS dst FROM reach WHERE {final_test(nfa)}"


def views(graph: str, catalog) -> str:
    """CTEs edges and view_edges (src, label, dst)."""
    out, parts = [f"edges AS MATERIALIZED ({EDGES[graph]})"], []
    for i, (name, v) in enumerate(catalog.views.items()):
        out.append(reach_ctes(v, name=f"_{i}"))
        parts.append(f"SELECT DISTINCT origin AS src, '{name}' AS label, node AS dst FROM reach_{i} WHERE {final_test(v)}")
    out.append(f"view_edges AS MATERIALIZED ({' UNION ALL '.join(parts)})")
    return ", ".join(out)
