"""Sources, sinks, joins, aggregates, windows, sets, functions and streams around the path engine."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.functions import language as L
from pathviews.lang.automata import Dfa
from pathviews.operators import reach as E
from pathviews.operators import tables as T
from pathviews.oracle import GRAPH_SQL, NODE_SQL, answer_sql, values_sql
from pathviews.plans import rewriting as P
from pathviews.registry.evaluation import WORKLOADS, made, run_workload, workload_sql
from pathviews.sources import catalog as C
from pathviews.sources import graphs as G
from pathviews.sources.shared import cut, shared_dir
from pathviews.streaming import chains as Z

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def add(name: str, query: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLE_SQL[name] = sql


def _folder(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


edges = lambda name: lambda spark, sf_dir: G.load_graph(spark, sf_dir, name).edges
for _name, _sql in GRAPH_SQL.items():
    add(f"o02_graph_{_name}", edges(_name), _sql)
    add(f"o02_nodes_{_name}", lambda spark, sf_dir, n=_name: G.load_graph(spark, sf_dir, n).nodes, f"WITH edges AS ({_sql}) {NODE_SQL[_name]}" if "edges" in NODE_SQL[_name] else NODE_SQL[_name])
add("o01_table_scan", lambda spark, sf_dir: G.load_table(spark, sf_dir, "nation").select("n_nationkey", "n_name"), "SELECT n_nationkey, n_name FROM nation")


def _round_trip(fmt: str) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        path = _folder(spark, f"edges-{fmt}")
        G.write_edges(G.load_graph(spark, sf_dir, "dialog").edges, path, fmt)
        return G.read_edges(spark, path, fmt)

    return query


for _fmt in ("parquet", "orc", "json", "csv", "text"):
    add(f"o03_edges_{_fmt}", _round_trip(_fmt), GRAPH_SQL["dialog"])
add("o04_json_objects", lambda spark, sf_dir: G.edges_from_json(G.load_table(spark, sf_dir, "events"), G.node_id("e", "event_id"), "props"), "SELECT 'e:' || event_id AS src, 'k' AS label, 'val:' || json_extract_string(props, '$.k') AS dst FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL")
add("o05_html_links", lambda spark, sf_dir: G.load_table(spark, sf_dir, "pages").select("page_id", F.explode(G.links("html")).alias("link")), "SELECT page_id, unnest(regexp_extract_all(html, '<a href=\"([^\"]*)\"', 1)) AS link FROM pages")
add("o06_node_fetch", lambda spark, sf_dir: G.NodeStore(G.load_graph(spark, sf_dir, "web").edges).fetch(spark.range(20).select(F.concat(F.lit("g:"), F.col("id")).alias("node"))), f"SELECT * FROM ({GRAPH_SQL['web']}) WHERE src IN (SELECT 'g:' || i FROM range(20) t(i))")
add("o06_fetched_by_datasource", lambda spark, sf_dir: T.fetched_by_source(spark, G.load_graph(spark, sf_dir, "dialog").edges), GRAPH_SQL["dialog"])


def _catalog(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog = C.ViewCatalog(spark, _folder(spark, "views"))
    graph = G.load_graph(spark, sf_dir, "web")
    s = made("w06b")[0]
    for name in s.views:
        catalog.save(name, WORKLOADS["w06b"].views[name], E.answer(graph, s.views[name], s.labels), len(s.views[name].arcs))
    catalog.drop("v1")
    return catalog.load("v2")


add("o07_view_catalog", _catalog, "WITH h AS (SELECT 'g:' || page_id AS g, regexp_extract(url, '^https?://([^/]+)', 1) AS h FROM pages) SELECT DISTINCT a.g AS src, b.g AS dst FROM h a JOIN h b ON a.h = b.h")
add("o08_table_function", lambda spark, sf_dir: L.register(spark).sql("SELECT * FROM language_words('(a+b).a', 3)"), values_sql(["word", "length"], [("a a", 2), ("b a", 2)], {"length": "INTEGER"}))
add("o09_relabel", lambda spark, sf_dir: G.load_graph(spark, sf_dir, "trade").where("label in ('lives_in', 'based_in')").relabel(F.when(F.col("label") == "lives_in", "is_of").otherwise("is_of")).edges, "SELECT 'c:' || c_custkey AS src, 'is_of' AS label, 'n:' || c_nationkey AS dst FROM customer UNION SELECT 's:' || s_suppkey, 'is_of', 'n:' || s_nationkey FROM supplier")
add("o10_label_pruning", lambda spark, sf_dir: G.load_graph(spark, sf_dir, "trade").only(["in_region"]).edges, "SELECT 'n:' || n_nationkey AS src, 'in_region' AS label, 'r:' || n_regionkey AS dst FROM nation")
add("o11_decode", lambda spark, sf_dir: G.load_graph(spark, sf_dir, "dialog").nodes.select(G.decode(F.col("node")).alias("n")).select("n.kind", "n.key"), "SELECT 'd' AS kind, conv_id || ':' || turn AS key FROM conversations")

# joins
_w01 = lambda: made("w01", "identity")
add("j01_superstep_join", lambda spark, sf_dir: T.one_step(spark, G.load_graph(spark, sf_dir, "trade"), _w01()[1], _w01()[0].labels), "SELECT DISTINCT 'c:' || o_custkey AS src, 'o:' || o_orderkey AS node, 1 AS state FROM orders")
add("j02_broadcast_arcs", lambda spark, sf_dir: E.transitions(spark, _w01()[1]).groupBy("kind").count().withColumnRenamed("count", "arcs"), values_sql(["kind", "arcs"], [("label", 5)], {"arcs": "BIGINT"}))
add("j03_semi_and_anti", lambda spark, sf_dir: T.restrict(G.load_graph(spark, sf_dir, "click").nodes, T.targets(G.load_graph(spark, sf_dir, "click").edges), keep=False), f"SELECT node FROM ({NODE_SQL['click']}) WHERE node NOT IN (SELECT dst FROM ({GRAPH_SQL['click']}))")
add("j04_theta_join", lambda spark, sf_dir: T.join_where(G.load_table(spark, sf_dir, "region").select("r_regionkey"), G.load_table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey"), F.col("r_regionkey") < F.col("n_regionkey"), 10_000), "SELECT r_regionkey, n_nationkey, n_regionkey FROM region JOIN nation ON r_regionkey < n_regionkey")
add("j05_hit_split", lambda spark, sf_dir: T.split_hits(spark.range(10).select(F.col("id").cast("string").alias("src")), spark.range(0, 10, 3).select(F.col("id").cast("string").alias("src"))), values_sql(["hit", "rows"], [(True, 4), (False, 6)], {"rows": "BIGINT"}))
add("j06_as_of", lambda spark, sf_dir: T.as_of(G.load_table(spark, sf_dir, "events").where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase")), G.load_table(spark, sf_dir, "events").where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("viewed")), "user_id", "ts", "viewed").select("purchase", "viewed"), "SELECT p.event_id AS purchase, v.event_id AS viewed FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
add("j06_gap_edges", lambda spark, sf_dir: G.click(spark, sf_dir, max_gap=3600.0).edges, "SELECT src, label, dst FROM (SELECT 'e:' || event_id AS src, lead(event_type) OVER w AS label, 'e:' || lead(event_id) OVER w AS dst, epoch_us(lead(ts) OVER w) - epoch_us(ts) AS gap FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE dst IS NOT NULL AND gap <= 3600000000")
add("j07_self_join_chain", lambda spark, sf_dir: E.answer_unrolled(E.as_symbols(G.load_graph(spark, sf_dir, "click").edges, ("view", "click"), ["view", "click"]), P.language("view.click.view", ("view", "click")), G.load_graph(spark, sf_dir, "click").nodes), answer_sql("click", P.language("view.click.view", ("view", "click")), ("view", "click")))


def _diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.diff(run_workload(spark, sf_dir, "w13", "direct")[0], run_workload(spark, sf_dir, "w13", "saturated")[0])


add("j08_full_outer_diff", _diff, f"SELECT count(*) AS both, 0::BIGINT AS only_left, 0::BIGINT AS only_right FROM ({workload_sql('w13')})")

# aggregates
add("g01_label_stats", lambda spark, sf_dir: T.label_stats(G.load_graph(spark, sf_dir, "trade").edges), f"SELECT label, count(*) AS edges, count(DISTINCT src) AS sources, count(DISTINCT dst) AS targets FROM ({GRAPH_SQL['trade']}) GROUP BY label")
add("g01_degrees", lambda spark, sf_dir: T.degrees(G.load_graph(spark, sf_dir, "web").edges), f"SELECT src AS node, count(*) AS degree FROM ({GRAPH_SQL['web']}) GROUP BY src")
_WALK = (made("w06", "identity")[1], made("w06", "identity")[0].labels)
add("g02_degree_quantiles", lambda spark, sf_dir: T.degree_quantiles(G.load_graph(spark, sf_dir, "web").edges))
add("g02_quantiles_within", lambda spark, sf_dir: T.quantiles_within(G.load_graph(spark, sf_dir, "web").edges, 0.05), "SELECT measure, TRUE AS within FROM (VALUES ('nodes'), ('quantiles')) AS v(measure)")
add("g02_estimated_answers", lambda spark, sf_dir: E.estimate_answers(E.as_symbols(G.load_graph(spark, sf_dir, "web").edges, _WALK[1], ["nav", "listed", "host"]), _WALK[0], G.load_graph(spark, sf_dir, "web").nodes, 0.5))
add("g02_estimate_within", lambda spark, sf_dir: E.estimate_answers(E.as_symbols(G.load_graph(spark, sf_dir, "web").edges, _WALK[1], ["nav", "listed", "host"]), _WALK[0], G.load_graph(spark, sf_dir, "web").nodes, 0.5).crossJoin(run_workload(spark, sf_dir, "w06", "direct")[0].agg(F.count("*").alias("answers"))).select((F.abs(F.col("estimate") - F.col("answers")) <= 0.25 * F.col("answers")).alias("within")), "SELECT TRUE AS within")
for _mode, _clause in (("rollup", "ROLLUP (label, kind)"), ("cube", "CUBE (label, kind)"), ("sets", "GROUPING SETS ((label), (kind))")):
    add(f"g03_{_mode}", lambda spark, sf_dir, m=_mode: T.access_report(G.load_graph(spark, sf_dir, "trade").edges, m), f"SELECT label, kind, count(*) AS edges FROM (SELECT label, split_part(src, ':', 1) AS kind FROM ({GRAPH_SQL['trade']})) GROUP BY {_clause}")
add("g04_covered_sources", lambda spark, sf_dir: T.covered_sources(G.load_graph(spark, sf_dir, "web").edges.where("label = 'nav'").select("src", "dst"), G.load_graph(spark, sf_dir, "web").edges.where("label = 'nav' and src = 'g:0'").select("dst")), f"WITH e AS (SELECT src, dst FROM ({GRAPH_SQL['web']}) WHERE label = 'nav'), b AS (SELECT DISTINCT dst FROM e WHERE src = 'g:0') SELECT src FROM e JOIN b USING (dst) GROUP BY src HAVING count(DISTINCT dst) = (SELECT count(*) FROM b)")
add("g05_collected_words", lambda spark, sf_dir: T.out_labels(G.load_graph(spark, sf_dir, "trade").where("src LIKE 'n:%'").edges), f"SELECT src, array_to_string(list_sort(list(DISTINCT label)), ',') AS labels FROM ({GRAPH_SQL['trade']}) WHERE src LIKE 'n:%' GROUP BY src")
add("g06_distinct_pairs", lambda spark, sf_dir: G.load_graph(spark, sf_dir, "trade").where("label = 'sold_by'").edges.select("src", "dst").distinct(), "SELECT DISTINCT 'p:' || l_partkey AS src, 's:' || l_suppkey AS dst FROM lineitem")
add("g07_label_pivot", lambda spark, sf_dir: T.label_pivot(G.load_table(spark, sf_dir, "events"), "user_id", "event_type", ["view", "click", "purchase", "signup", "error"]), "SELECT user_id, count(*) FILTER (event_type = 'view') AS \"view\", count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase, count(*) FILTER (event_type = 'signup') AS signup, count(*) FILTER (event_type = 'error') AS error FROM events GROUP BY user_id")

# windows, sorting, sets
add("n01_chain_edges", edges("click"), GRAPH_SQL["click"])
add("n02_nearest", edges("near"), GRAPH_SQL["near"])
add("n03_running_sums", lambda spark, sf_dir: T.recent_counts(G.load_table(spark, sf_dir, "events"), 3600), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS recent FROM (SELECT event_id, user_id, date_trunc('second', ts) AS ts FROM events)")
add("s01_hubs", lambda spark, sf_dir: T.hubs(G.load_graph(spark, sf_dir, "trade").edges, 10), f"SELECT src AS node, count(*) AS degree FROM ({GRAPH_SQL['trade']}) GROUP BY src ORDER BY degree DESC, node LIMIT 10")
_nav, _host = "label = 'nav'", "label = 'host'"
add("t01_union", lambda spark, sf_dir: T.union_answers(G.load_graph(spark, sf_dir, "web").edges.where(_nav).select("src"), G.load_graph(spark, sf_dir, "web").edges.where(_host).select("src")), "SELECT 'g:' || page_id AS src FROM pages")
add("t01_intersect", lambda spark, sf_dir: T.common(G.load_graph(spark, sf_dir, "web").edges.where(_nav).select("src"), G.load_graph(spark, sf_dir, "web").edges.where(_host).select("src")), f"SELECT DISTINCT src FROM ({GRAPH_SQL['web']}) WHERE label = 'nav'")
add("t01_except", lambda spark, sf_dir: T.missing(G.load_graph(spark, sf_dir, "web").edges.where(_host).select("src"), G.load_graph(spark, sf_dir, "web").edges.where(_nav).select("src")), f"SELECT 'g:' || page_id AS src FROM pages EXCEPT SELECT src FROM ({GRAPH_SQL['web']}) WHERE label = 'nav'")

# functions
add("f01_text_keys", lambda spark, sf_dir: G.load_table(spark, sf_dir, "documents").select("doc_id", G.text_key("text").alias("key")), "SELECT doc_id, md5(text) AS key FROM documents")
add("f02_days", lambda spark, sf_dir: G.load_table(spark, sf_dir, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("events")), "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS events FROM events GROUP BY 1")
add("f03_cosine", lambda spark, sf_dir: T.neighbours_in_order(G.load_table(spark, sf_dir, "embeddings")), "WITH p AS (SELECT a.vec_id, a.embedding AS x, b.embedding AS y FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1) SELECT vec_id, round(list_sum(list_transform(range(1, 65), lambda i: x[i]::DOUBLE * y[i]::DOUBLE)) / (sqrt(list_sum(list_transform(x, lambda v: v::DOUBLE * v::DOUBLE))) * sqrt(list_sum(list_transform(y, lambda v: v::DOUBLE * v::DOUBLE)))), 6) AS cosine FROM p")
add("f04_dfa_run", lambda spark, sf_dir: T.accepted_chains(G.load_table(spark, sf_dir, "conversations"), P.language("(user.assistant)*.user?", ("assistant", "system", "user"))), "SELECT conv_id, regexp_full_match(string_agg(CASE role WHEN 'user' THEN 'u' WHEN 'assistant' THEN 'a' ELSE 's' END, '' ORDER BY turn), '(ua)*u?') AS accepted FROM conversations GROUP BY conv_id")
add("f05_json_label", lambda spark, sf_dir: G.load_table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
add("f06_conditional_label", lambda spark, sf_dir: G.click(spark, sf_dir, label=F.when(F.col("value") > 50, F.concat("event_type", F.lit("_high"))).otherwise(F.col("event_type"))).edges.groupBy("label").agg(F.count("*").alias("edges")), "SELECT label, count(*) AS edges FROM (SELECT lead(CASE WHEN value > 50 THEN event_type || '_high' ELSE event_type END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS label FROM events) WHERE label IS NOT NULL GROUP BY label")

# streams
_W04 = ("signup.(view+click)*.purchase", ("click", "purchase", "signup", "view"))


def _w04() -> Dfa:
    return P.language(_W04[0], _W04[1])


add("z01_streamed_automaton", lambda spark, sf_dir: Z.run_once(spark, sf_dir, _w04(), _folder(spark, "stream")), workload_sql("w04"))
add("z02_late_events", lambda spark, sf_dir: Z.run_once(spark, sf_dir, _w04(), _folder(spark, "late"), parts=3, shuffled=True), workload_sql("w04"))
add("z03_windows", lambda spark, sf_dir: Z.windowed_counts(G.load_table(spark, sf_dir, "events"), "1 day"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS events FROM events GROUP BY 1, 2")
add("z03_sessions", lambda spark, sf_dir: Z.session_counts(G.load_table(spark, sf_dir, "events"), 6 * 3600), "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS n FROM g) SELECT user_id, count(DISTINCT n)::BIGINT AS sessions FROM s GROUP BY user_id")
add("z03_streamed_windows", lambda spark, sf_dir: Z.streamed_windows(spark, sf_dir, _folder(spark, "windows")), ORACLE_SQL["z03_windows"])
add("z03_streamed_sessions", lambda spark, sf_dir: Z.streamed_sessions(spark, sf_dir, _folder(spark, "sessions"), 6 * 3600), ORACLE_SQL["z03_sessions"])
add("z04_incremental_views", lambda spark, sf_dir: Z.grown_view(spark, sf_dir, made("w06")[0]), answer_sql("web", made("w06")[0].views["v1"], made("w06")[0].labels))
add("z05_edge_stream", lambda spark, sf_dir: Z.edge_stream(spark, G.load_graph(spark, sf_dir, "dialog").edges, _folder(spark, "edges")), GRAPH_SQL["dialog"])
add("w20_edges_by_time", lambda spark, sf_dir: Z.run_once(spark, sf_dir, _w04(), _folder(spark, "days"), parts=4), workload_sql("w04"))

# user functions
add("u01_accepts", lambda spark, sf_dir: L.register(spark).sql("SELECT w, accepts('(a+b)*.a', split(w, ' ')) AS accepted FROM VALUES ('a b a'), ('a b') AS t(w)"), values_sql(["w", "accepted"], [("a b a", True), ("a b", False)]))
add("u01_rewrite_sql", lambda spark, sf_dir: L.register(spark).sql("SELECT word FROM rewriting_words('a.b.a', map('v', 'a.b'), 4)"), values_sql(["word"], [("v a",)]))
add("u02_folded_state", lambda spark, sf_dir: L.folded_states(G.load_table(spark, sf_dir, "conversations"), P.language("(user.assistant)*.user?", ("assistant", "system", "user"))), ORACLE_SQL["f04_dfa_run"])
add("u03_factors", lambda spark, sf_dir: L.register(spark).sql("SELECT * FROM eligible_factors('S R S R S', 'R.S.R.S + S.R.S.R + R.S.R.R.S.R + S.S + S.R.S.R.S + S.S.S', map('m', 'R.S.R + S'))"), values_sql(["view", "first", "stop", "after"], [("m", 1, 4, "S m S")], {"first": "INTEGER", "stop": "INTEGER"}))
