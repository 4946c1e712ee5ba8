"""DuckDB SQL of the graphs and of path answers, written apart from the Spark loaders, to check them against."""

from __future__ import annotations

from pathviews.lang.automata import Dfa, useful
from pathviews.plans.rewriting import OTHER

GRAPH_SQL = {
    "trade": """
        SELECT 'n:' || n_nationkey AS src, 'in_region' AS label, 'r:' || n_regionkey AS dst FROM nation
        UNION SELECT 'r:' || n_regionkey, 'has_nation', 'n:' || n_nationkey FROM nation
        UNION SELECT 'c:' || c_custkey, 'lives_in', 'n:' || c_nationkey FROM customer
        UNION SELECT 'n:' || c_nationkey, 'has_customer', 'c:' || c_custkey FROM customer
        UNION SELECT 's:' || s_suppkey, 'based_in', 'n:' || s_nationkey FROM supplier
        UNION SELECT 'n:' || s_nationkey, 'hosts', 's:' || s_suppkey FROM supplier
        UNION SELECT 'c:' || o_custkey, 'placed', 'o:' || o_orderkey FROM orders
        UNION SELECT 'o:' || o_orderkey, 'placed_by', 'c:' || o_custkey FROM orders
        UNION SELECT 'o:' || l_orderkey, 'contains', 'p:' || l_partkey FROM lineitem
        UNION SELECT 'p:' || l_partkey, 'sold_by', 's:' || l_suppkey FROM lineitem
        UNION SELECT 'o:' || l_orderkey, 'ships_from', 's:' || l_suppkey FROM lineitem""",
    "click": """
        SELECT DISTINCT src, label, dst FROM (
            SELECT 'e:' || event_id AS src, lead(event_type) OVER w AS label, 'e:' || lead(event_id) OVER w AS dst
            FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE dst IS NOT NULL""",
    "web": """
        WITH nav AS (SELECT page_id, unnest(regexp_extract_all(html, '<a href="([^"]*)"', 1)) AS t FROM pages)
        SELECT 'g:' || page_id AS src, 'nav' AS label, 't:' || t AS dst FROM nav
        UNION SELECT 't:' || t, 'listed', 'g:' || page_id FROM nav
        UNION SELECT 'g:' || page_id, 'host', 'h:' || regexp_extract(url, '^https?://([^/]+)', 1) FROM pages
        UNION SELECT 'h:' || regexp_extract(url, '^https?://([^/]+)', 1), 'serves', 'g:' || page_id FROM pages""",
    "dialog": """
        SELECT DISTINCT src, label, dst FROM (
            SELECT 'd:' || conv_id || ':' || turn AS src, lead(role) OVER w AS label, 'd:' || conv_id || ':' || lead(turn) OVER w AS dst
            FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)) WHERE dst IS NOT NULL""",
    "corpus": """
        WITH firsts AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY md5(text)) AS f FROM documents)
        SELECT 'doc:' || doc_id AS src, 'from' AS label, 'src:' || source AS dst FROM documents
        UNION SELECT 'src:' || source, 'holds', 'doc:' || doc_id FROM documents
        UNION SELECT 'doc:' || doc_id, 'in_lang', 'lang:' || lang FROM documents
        UNION SELECT 'doc:' || doc_id, 'copy', 'doc:' || f FROM firsts WHERE doc_id <> f
        UNION SELECT 'doc:' || f, 'copy', 'doc:' || doc_id FROM firsts WHERE doc_id <> f
        UNION SELECT 'doc:' || d.doc_id, 'quotes', 'item:' || b.item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)
        UNION SELECT 'doc:' || doc_id, 'good', 'doc:' || doc_id FROM labels WHERE quality = 1
        UNION SELECT 'doc:' || doc_id, 'bad', 'doc:' || doc_id FROM labels WHERE quality = 0
        UNION SELECT 'doc:' || doc_id, 'toxic', 'doc:' || doc_id FROM labels WHERE toxic = 1""",
    "near": """
        WITH s AS (
            SELECT a.vec_id AS a, b.vec_id AS b, a.label = b.label AS same,
                   round(list_sum(list_transform(range(1, len(a.embedding) + 1), lambda i: a.embedding[i]::DOUBLE * b.embedding[i]::DOUBLE))
                   / (sqrt(list_sum(list_transform(a.embedding, lambda x: x::DOUBLE * x::DOUBLE))) * sqrt(list_sum(list_transform(b.embedding, lambda x: x::DOUBLE * x::DOUBLE)))), 9) AS s
            FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id),
        t AS (SELECT *, row_number() OVER (PARTITION BY a ORDER BY s DESC, b) AS place FROM s)
        SELECT 'v:' || a AS src, CASE WHEN same THEN 'near_same' ELSE 'near_other' END AS label, 'v:' || b AS dst FROM t WHERE place <= 3""",
}

NODE_SQL = {
    "trade": "SELECT 'r:' || r_regionkey AS node FROM region UNION SELECT 'n:' || n_nationkey FROM nation UNION SELECT 'c:' || c_custkey FROM customer UNION SELECT 's:' || s_suppkey FROM supplier UNION SELECT 'o:' || o_orderkey FROM orders UNION SELECT 'p:' || p_partkey FROM part",
    "click": "SELECT 'e:' || event_id AS node FROM events",
    "web": "SELECT 'g:' || page_id AS node FROM pages UNION SELECT src FROM edges",
    "dialog": "SELECT 'd:' || conv_id || ':' || turn AS node FROM conversations",
    "corpus": "SELECT 'doc:' || doc_id AS node FROM documents UNION SELECT dst FROM edges UNION SELECT src FROM edges",
    "near": "SELECT 'v:' || vec_id AS node FROM embeddings",
}


def reach_ctes(graph: str, d: Dfa, labels: tuple[str, ...], seeds: str | None = None, name: str = "reach", head: bool = True) -> str:
    """Common tables edges, nodes (with ``head``) and the reach rows of an automaton, under ``name``."""
    d = useful(d)
    named = ", ".join(f"'{x}'" for x in labels if x != OTHER) or "''"
    arcs = ", ".join(f"({p}, '{s}', {q})" for p, a in enumerate(d.arcs) for s, q in sorted(a.items())) or "(-1, '', -1)"
    first = f"edges AS MATERIALIZED ({GRAPH_SQL[graph]}), nodes AS MATERIALIZED ({NODE_SQL[graph]}), " if head else ""
    return (
        f"{first}{name}_arcs(state, sym, nxt) AS (SELECT * FROM (VALUES {arcs}) AS v(state, sym, nxt)), "
        f"{name}_moves AS MATERIALIZED (SELECT e.src, a.state, a.nxt, e.dst FROM edges e JOIN {name}_arcs a ON a.sym = CASE WHEN e.label IN ({named}) THEN e.label ELSE '{OTHER}' END), "
        f"{name}(src, node, state) AS (SELECT node, node, 0 FROM ({seeds or 'SELECT node FROM nodes'}) UNION "
        f"SELECT r.src, m.dst, m.nxt FROM {name} r JOIN {name}_moves m ON m.src = r.node AND m.state = r.state)"
    )


def pairs_of(d: Dfa, name: str = "reach") -> str:
    ends = ", ".join(map(str, sorted(useful(d).finals))) or "-1"
    return f"SELECT DISTINCT src, node AS dst FROM {name} WHERE state IN ({ends})"


def answer_sql(graph: str, d: Dfa, labels: tuple[str, ...], seeds: str | None = None) -> str:
    return f"WITH RECURSIVE {reach_ctes(graph, d, labels, seeds)} {pairs_of(d)}"


def values_sql(columns: list[str], rows: list[tuple], casts: dict[str, str] | None = None) -> str:
    """Literal rows as SQL."""

    def literal(x: object) -> str:
        if x is None:
            return "NULL"
        if isinstance(x, bool):
            return "TRUE" if x else "FALSE"
        return str(x) if isinstance(x, (int, float)) else "'" + str(x).replace("'", "''") + "'"

    casts = casts or {}
    picked = ", ".join(f"CAST({c} AS {casts[c]}) AS {c}" if c in casts else c for c in columns)
    return f"SELECT {picked} FROM (VALUES {', '.join('(' + ', '.join(map(literal, r)) + ')' for r in rows)}) AS v({', '.join(columns)})"
