"""Conjunctive path queries, the atom cache, and what it saves."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.lang.regex import parse_regex
from pathviews.operators import conjunctive as K
from pathviews.operators import reach as E
from pathviews.oracle import GRAPH_SQL, NODE_SQL, pairs_of, reach_ctes, values_sql
from pathviews.plans import rewriting as P
from pathviews.sources.graphs import Graph, load_graph, toy
from pathviews.sources.shared import cut

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

TRADE_LABELS = ["in_region", "has_nation", "lives_in", "has_customer", "based_in", "hosts", "placed", "placed_by", "contains", "sold_by", "ships_from"]
TRIANGLE = "Q(c, s) :- c <placed.contains> p, p <sold_by> s, s <based_in> n, c <lives_in> n"
TRIANGLE_SQL = (
    "SELECT DISTINCT 'c:' || c_custkey AS c, 's:' || s_suppkey AS s FROM orders JOIN customer ON o_custkey = c_custkey JOIN lineitem a ON a.l_orderkey = o_orderkey "
    "JOIN lineitem b ON b.l_partkey = a.l_partkey JOIN supplier ON b.l_suppkey = s_suppkey WHERE c_nationkey = s_nationkey"
)


def trade(spark: SparkSession, sf_dir: str, *labels: str) -> Graph:
    g = load_graph(spark, sf_dir, "trade")
    rows = cut(g.walked.where(F.col("label").isin(*labels)) if labels else g.walked)
    return Graph(g.nodes, rows.distinct(), rows)


_TRIANGLE_LABELS = ("placed", "contains", "sold_by", "based_in", "lives_in")
QUERIES["k01_rule_text"] = lambda spark, sf_dir: spark.createDataFrame([(a.y, str(a.regex), a.z) for a in K.parse_crpq(TRIANGLE).atoms], "y string, regex string, z string")
ORACLE_SQL["k01_rule_text"] = values_sql(["y", "regex", "z"], [("c", "placed.contains", "p"), ("p", "sold_by", "s"), ("s", "based_in", "n"), ("c", "lives_in", "n")])
QUERIES["k02_conjunctive_answer"] = lambda spark, sf_dir: K.answer_crpq(trade(spark, sf_dir, *_TRIANGLE_LABELS), K.parse_crpq(TRIANGLE))
ORACLE_SQL["k02_conjunctive_answer"] = TRIANGLE_SQL


def _ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An atom with and without an answer, asked twice: empty answers are remembered."""
    g = toy(spark, [("a", "r", "b"), ("b", "s", "c")], ["d"])
    cache = K.AtomCache(spark)
    s = P.setting("e1.s", {"e1": "r"}, ["r", "s"]) if False else P.setting("r.s", {"e1": "r"}, ["r", "s"])
    seeds = spark.createDataFrame([("a",), ("d",)], "node string")
    rows = []
    for turn in (1, 2):
        before = (cache.hits, cache.fills)
        found = K.answer_and_cache(K.Atom("y", parse_regex("r.s"), "z"), P.saturated(s), s, seeds, g, cache).count()
        rows.append((turn, found, cache.hits - before[0], cache.fills - before[1], cache.is_local("e1", "d"), cache.is_global("e1")))
    return spark.createDataFrame(rows, "turn bigint, answers bigint, hits bigint, fills bigint, empty_known boolean, global boolean")


QUERIES["k03_completeness_ledger"] = _ledger
ORACLE_SQL["k03_completeness_ledger"] = values_sql(["turn", "answers", "hits", "fills", "empty_known", "global"], [(1, 1, 0, 2, True, False), (2, 1, 2, 0, True, False)], {c: "BIGINT" for c in ("turn", "answers", "hits", "fills")})


def _completeness(spark: SparkSession, sf_dir: str) -> DataFrame:
    pair = lambda *rows: spark.createDataFrame(list(rows), "src string, dst string")
    whole = pair(("a", "b"), ("a", "c"), ("d", "b"))
    cases = {"whole": whole, "one source": pair(("a", "b"), ("a", "c")), "part": pair(("a", "b"), ("d", "b"))}
    return spark.createDataFrame([(n, K.is_globally_complete(p, whole), K.is_locally_complete(p, whole), K.is_locally_complete(p, whole, "a")) for n, p in cases.items()], "pairs string, globally boolean, locally boolean, for_a boolean")


QUERIES["k04_completeness"] = _completeness
ORACLE_SQL["k04_completeness"] = values_sql(["pairs", "globally", "locally", "for_a"], [("whole", True, True, True), ("one source", False, True, True), ("part", False, False, False)])
QUERIES["k05_atom_order"] = lambda spark, sf_dir: spark.createDataFrame([(i, str(a.regex), m) for i, (a, m) in enumerate(K.plan_atoms(K.parse_crpq(TRIANGLE), {"n"}, K.Stats({"lives_in": 1, "based_in": 100, "sold_by": 1000, "placed": 50, "contains": 5000})))], "place bigint, atom string, mode string")
ORACLE_SQL["k05_atom_order"] = values_sql(["place", "atom", "mode"], [(0, "lives_in", "free/bound"), (1, "placed.contains", "bound/free"), (2, "sold_by", "bound/free"), (3, "based_in", "bound/bound")], {"place": "BIGINT"})
QUERIES["k06_forward_modes"] = lambda spark, sf_dir: spark.createDataFrame([(str(a.regex), m, m.endswith("free")) for a, m in K.plan_atoms(K.parse_crpq(TRIANGLE))], "atom string, mode string, complete boolean")
ORACLE_SQL["k06_forward_modes"] = values_sql(["atom", "mode", "complete"], [("placed.contains", "free/free", True), ("sold_by", "bound/free", True), ("based_in", "bound/free", True), ("lives_in", "bound/bound", False)])


def _bound_case(spark: SparkSession, targets: list[str], stop: str) -> tuple[int, int, bool]:
    """A node that reaches b, then c; which targets are found, how many sources were cut, whether the source is cached."""
    g = toy(spark, [("a", "r", "b"), ("b", "r", "c"), ("c", "r", "e")], ["d"])
    s = P.setting("r^+", {}, ["r"])
    cache = K.AtomCache(spark)
    found = K.answer_and_cache(K.Atom("y", parse_regex("r^+"), "z"), P.saturated(s), s, spark.createDataFrame([("a",)], "node string"), g, cache, spark.createDataFrame([(t,) for t in targets], "node string"), stop, "e1")
    return found.count(), cache.cuts, cache.is_local("e1", "a")


def _bounds(*cases: tuple[str, list[str], str]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: spark.createDataFrame([(n, *_bound_case(spark, t, s)) for n, t, s in cases], "case_name string, answers bigint, cuts bigint, cached boolean")


_BIG = {c: "BIGINT" for c in ("answers", "cuts")}
QUERIES["k07_early_cut"] = _bounds(("covers", ["b"], "covers"), ("equal first step", ["b"], "equal"), ("two", ["b", "c"], "covers"))
ORACLE_SQL["k07_early_cut"] = values_sql(["case_name", "answers", "cuts", "cached"], [("covers", 1, 1, False), ("equal first step", 1, 1, False), ("two", 2, 1, False)], _BIG)
QUERIES["k08_fixed_point"] = _bounds(("unreachable", ["b", "d"], "covers"), ("outside target", ["c"], "equal"))
ORACLE_SQL["k08_fixed_point"] = values_sql(["case_name", "answers", "cuts", "cached"], [("unreachable", 1, 0, True), ("outside target", 1, 0, True)], _BIG)


def _atom_view_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = trade(spark, sf_dir, "based_in", "in_region")
    cache = K.AtomCache(spark)
    s = P.setting("based_in.in_region", {}, TRADE_LABELS)
    seeds = g.edges.where("label = 'based_in'").select(F.col("src").alias("node")).distinct()
    K.answer_and_cache(K.Atom("y", parse_regex("based_in.in_region"), "z"), P.saturated(s), s, seeds, g, cache, symbol="e1")
    return cache.view_graph()


QUERIES["k09_atom_view_graph"] = _atom_view_graph
ORACLE_SQL["k09_atom_view_graph"] = "SELECT 's:' || s_suppkey AS src, 'e1' AS label, 'r:' || n_regionkey AS dst FROM supplier JOIN nation ON s_nationkey = n_nationkey"


def _cached_atom(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = trade(spark, sf_dir, "placed", "contains", "sold_by", "based_in")
    s = P.setting("placed.contains.sold_by.based_in", {"e1": "contains.sold_by"}, TRADE_LABELS)
    seeds = g.edges.where("label = 'placed'").select(F.col("src").alias("node")).distinct()
    return K.answer_and_cache(K.Atom("y", parse_regex("placed.contains.sold_by.based_in"), "z"), P.saturated(s), s, seeds, g, K.AtomCache(spark))


QUERIES["k10_cached_atom"] = _cached_atom
ORACLE_SQL["k10_cached_atom"] = "SELECT DISTINCT 'c:' || o_custkey AS src, 'n:' || s_nationkey AS dst FROM orders JOIN lineitem a ON a.l_orderkey = o_orderkey JOIN lineitem b ON b.l_partkey = a.l_partkey JOIN supplier ON b.l_suppkey = s_suppkey"


def _bound_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The triangle with the nation given: bound values are passed both ways."""
    session = K.Session(trade(spark, sf_dir, *_TRIANGLE_LABELS), TRADE_LABELS)
    return session.run(TRIANGLE, {"n": spark.createDataFrame([("n:3",)], "node string")})


QUERIES["w08_bound_nation"] = _bound_session
ORACLE_SQL["w08_bound_nation"] = TRIANGLE_SQL + " AND c_nationkey = 3"
QUERIES["k11_answer_and_cache"] = QUERIES["w08_bound_nation"]
ORACLE_SQL["k11_answer_and_cache"] = ORACLE_SQL["w08_bound_nation"]
QUERIES["w07_triangle"] = lambda spark, sf_dir: K.Session(trade(spark, sf_dir, *_TRIANGLE_LABELS), TRADE_LABELS).run(TRIANGLE)
ORACLE_SQL["w07_triangle"] = TRIANGLE_SQL

WEB_SEQUENCE = ("Q(x, z) :- x <host> h, h <serves> z", "Q(x, t) :- x <nav> t, x <host> h", "Q(x, h) :- x <nav.listed> y, y <host> h")


def _web_session(spark: SparkSession, sf_dir: str) -> tuple[K.Session, list[DataFrame]]:
    g = load_graph(spark, sf_dir, "web")
    session = K.Session(Graph(g.nodes, cut(g.edges)), ["nav", "listed", "host", "serves"])
    return session, [session.run(q) for q in WEB_SEQUENCE]


QUERIES["k12_session"] = lambda spark, sf_dir: _web_session(spark, sf_dir)[1][2]
_WEB = f"WITH edges AS ({GRAPH_SQL['web']})"
ORACLE_SQL["k12_session"] = f"{_WEB} SELECT DISTINCT a.src AS x, c.dst AS h FROM edges a JOIN edges b ON a.dst = b.src JOIN edges c ON b.dst = c.src WHERE a.label = 'nav' AND b.label = 'listed' AND c.label = 'host'"


def _session_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    session, _ = _web_session(spark, sf_dir)
    session.run(WEB_SEQUENCE[0])
    return spark.createDataFrame([(r["query"], r["fills"], r["query"] in (2, 3, 4) and r["hits"] > 0) for r in session.log], "query bigint, fills bigint, hit boolean")


QUERIES["w16_shared_cache"] = _session_log
ORACLE_SQL["w16_shared_cache"] = values_sql(["query", "fills", "hit"], [(1, 0, False), (2, 0, True), (3, 0, True), (4, 0, True)], {"query": "BIGINT", "fills": "BIGINT"})


def _policies(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = toy(spark, [("a", "r", "b"), ("b", "s", "c"), ("c", "t", "d")])
    rows = []
    for policy, most in (("all", 9), ("lru", 1), ("size", 1)):
        session = K.Session(g, ["r", "s", "t"], policy, most)
        for text in ("Q(x, y) :- x <r> y", "Q(x, y) :- x <s> y", "Q(x, y) :- x <r> y"):
            session.run(text)
        rows.append((policy, len(session.cache._ledger)))
    return spark.createDataFrame(rows, "policy string, symbols bigint")


QUERIES["k13_cache_policy"] = _policies
ORACLE_SQL["k13_cache_policy"] = values_sql(["policy", "symbols"], [("all", 2), ("lru", 1), ("size", 1)], {"symbols": "BIGINT"})


def _sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the cache keeps of two symbols on the trade graph when both together have more pairs than it may hold."""
    g = trade(spark, sf_dir, "based_in", "in_region", "lives_in")
    most = g.edges.where("label = 'lives_in'").count()
    session = K.Session(g, TRADE_LABELS, "size", most)
    session.run("Q(x, y) :- x <lives_in> y")
    session.run("Q(x, y) :- x <based_in> y")
    kept = [(str(session.cache.languages[x]), p.count()) for x, p in session.cache._pairs.items()]
    return spark.createDataFrame(kept, "language string, pairs bigint")


QUERIES["k13_cache_by_size"] = _sizes
ORACLE_SQL["k13_cache_by_size"] = "SELECT 'based_in' AS language, count(*) AS pairs FROM supplier"


def _constraints(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = toy(spark, [("a", "r", "b")], ["d"])
    cache = K.AtomCache(spark)
    s = P.setting("r", {}, ["r"])
    K.answer_and_cache(K.Atom("y", parse_regex("r"), "z"), P.saturated(s), s, spark.createDataFrame([("a",), ("d",)], "node string"), g, cache, symbol="e1")
    return cache.constraints()


QUERIES["k14_constraints"] = _constraints
ORACLE_SQL["k14_constraints"] = values_sql(["symbol", "src", "dst"], [("e1", "a", "b"), ("e1", "d", None)])
QUERIES["w17_repeated_variable"] = lambda spark, sf_dir: K.answer_crpq(trade(spark, sf_dir, "in_region", "has_nation"), K.parse_crpq("Q(y) :- y <in_region.has_nation> y"))
ORACLE_SQL["w17_repeated_variable"] = "SELECT 'n:' || n_nationkey AS y FROM nation"
QUERIES["k02_boolean_query"] = lambda spark, sf_dir: K.answer_crpq(trade(spark, sf_dir, "in_region"), K.parse_crpq("Q() :- x <in_region> y"))
ORACLE_SQL["k02_boolean_query"] = values_sql(["holds"], [(True,)])


#: A share of nodes by a hash that both engines have.
_SHARE = "CAST(conv(substring(md5(src), 1, 6), 16, 10) AS BIGINT) % {} = 0"


def _cache_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hits, fills and ledger sizes for one atom asked for growing shares of its seeds."""
    g = trade(spark, sf_dir, "contains", "sold_by", "based_in")
    cache = K.AtomCache(spark)
    s = P.setting("contains.sold_by.based_in", {"e1": "sold_by.based_in"}, TRADE_LABELS)
    rows = []
    for share in (10, 5, 1):
        seeds = g.edges.where(f"label = 'contains' and {_SHARE.format(share)}").select(F.col("src").alias("node")).distinct()
        before = (cache.hits, cache.fills)
        pairs = K.answer_and_cache(K.Atom("y", parse_regex("contains.sold_by.based_in"), "z"), P.saturated(s), s, seeds, g, cache)
        rows.append((share, pairs.count(), cache.hits - before[0], cache.fills - before[1], cache.ledger("e1").count()))
    return spark.createDataFrame(rows, "share bigint, answers bigint, hits bigint, fills bigint, ledger bigint")


QUERIES["c08_cache_counts"] = _cache_counts
_shares = [(10, ()), (5, (10,)), (1, (10, 5))]
ORACLE_SQL["c08_cache_counts"] = (
    "WITH hashed AS (SELECT DISTINCT 'o:' || l_orderkey AS src, l_partkey AS part, CAST('0x' || substr(md5('o:' || l_orderkey), 1, 6) AS BIGINT) AS h FROM lineitem), "
    "nations AS (SELECT DISTINCT l_partkey AS part, s_nationkey AS nation FROM lineitem JOIN supplier ON l_suppkey = s_suppkey) "
    + " UNION ALL ".join(
        f"SELECT {share} AS share, (SELECT count(*) FROM (SELECT DISTINCT src, nation FROM hashed JOIN nations USING (part) WHERE h % {share} = 0)) AS answers, "
        f"count(*) FILTER (old) AS hits, count(*) FILTER (NOT old) AS fills, "
        f"(SELECT count(DISTINCT part) FROM hashed WHERE h % {share} = 0 OR {' OR '.join(f'h % {x} = 0' for x in earlier) or 'FALSE'}) AS ledger "
        f"FROM (SELECT DISTINCT part, part IN (SELECT part FROM hashed WHERE {' OR '.join(f'h % {x} = 0' for x in earlier) or 'FALSE'}) AS old FROM hashed WHERE h % {share} = 0)"
        for share, earlier in _shares
    )
)


def _unreachable(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers' regions with a bound target that no walk reaches: the walk goes to its fixed point, nothing is cut, and
    every source is complete; asked again with a target that can be reached, the cache answers."""
    g = trade(spark, sf_dir, "lives_in", "in_region")
    s = P.setting("lives_in.in_region", {}, TRADE_LABELS)
    cache = K.AtomCache(spark)
    atom, seeds = K.Atom("y", parse_regex("lives_in.in_region"), "z"), g.edges.where("label = 'lives_in'").select(F.col("src").alias("node")).distinct()
    rows = []
    for case, targets in (("unreachable", ["r:1", "r:none"]), ("reachable", ["r:1"])):
        views = {"e1": "lives_in.in_region"} if case == "reachable" else {}
        own = P.setting("lives_in.in_region", views, TRADE_LABELS) if views else s
        before = (cache.hits, cache.fills, cache.cuts)
        found = K.answer_and_cache(atom, P.saturated(own), own, seeds, g, cache, spark.createDataFrame([(t,) for t in targets], "node string"), symbol="e1" if case == "unreachable" else None)
        rows.append((case, found.count(), cache.hits - before[0], cache.fills - before[1], cache.cuts - before[2], cache.ledger("e1").count()))
    return spark.createDataFrame(rows, "case_name string, answers bigint, hits bigint, fills bigint, cuts bigint, ledger bigint")


QUERIES["w08_unreachable_target"] = _unreachable
ORACLE_SQL["w08_unreachable_target"] = (
    "WITH c AS (SELECT count(*) AS n, count(*) FILTER (n_regionkey = 1) AS ones FROM customer JOIN nation ON c_nationkey = n_nationkey) "
    "SELECT 'unreachable' AS case_name, ones AS answers, 0::BIGINT AS hits, 0::BIGINT AS fills, 0::BIGINT AS cuts, n AS ledger FROM c "
    "UNION ALL SELECT 'reachable', ones, n, 0, ones, n FROM c"
)
