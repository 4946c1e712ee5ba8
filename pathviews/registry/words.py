"""Automata run over the words of a given table: the views and clicks that follow each other in users' event chains.

A word is up to six events of one user in a row, all views (a) or clicks (b); the empty word begins at every event. Each
query runs the automata under test over all words with their numbers, and its SQL matches them by DuckDB's own expressions.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType

from pathviews.lang import automata as A
from pathviews.lang import regex as R
from pathviews.operators import reach as E
from pathviews.oracle import GRAPH_SQL, answer_sql
from pathviews.plans import rewriting as P
from pathviews.sources.graphs import Graph, load_graph, load_table
from pathviews.sources.shared import cut

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

AB = ("a", "b")
LONGEST = 6
#: Expressions, and what DuckDB calls them.
REGEXES = {"star": "(a+b)*.a", "power": "a^3.b?", "plus": "a^+.b{1,2}", "wild": "_.a._", "empty": "!", "nothing": "()", "mixed": "(a.b)* + b.b"}
PATTERNS = {"star": "[ab]*a", "power": "aaab?", "plus": "a+b{1,2}", "wild": "[ab]a[ab]", "empty": None, "nothing": "", "mixed": "(ab)*|bb"}


def chain_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(word, times): all words of the event chains and how often each occurs."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    letter = F.when(F.col("event_type") == "view", "a").when(F.col("event_type") == "click", "b")
    rows = load_table(spark, sf_dir, "events").select(*[F.lead(letter, i).over(w).alias(f"l{i}") for i in range(LONGEST)])
    # a null letter ends all longer words
    found = F.array(F.lit(""), *[F.concat(*[F.col(f"l{j}") for j in range(i + 1)]) for i in range(LONGEST)])
    return rows.select(F.explode(found).alias("word")).where("word is not null").groupBy("word").agg(F.count("*").alias("times"))


_LEADS = ", ".join(f"lead(CASE event_type WHEN 'view' THEN 'a' WHEN 'click' THEN 'b' END, {i}) OVER w AS l{i}" for i in range(LONGEST))
WORDS_SQL = (
    f"rows AS (SELECT {_LEADS} FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), "
    f"words AS (SELECT word, count(*) AS times FROM (SELECT unnest(['', {', '.join(' || '.join(f'l{j}' for j in range(i + 1)) for i in range(LONGEST))}]) AS word FROM rows) WHERE word IS NOT NULL GROUP BY word)"
)


def accepted(machine: A.Dfa | A.Nfa) -> Column:
    return F.udf(lambda word: machine.accepts(tuple(word)), BooleanType(), useArrow=True)(F.col("word"))


def matches(pattern: str | None) -> str:
    return "FALSE" if pattern is None else f"regexp_full_match(word, '{pattern}')"


def lang(text: str) -> A.Dfa:
    return P.language(text, AB)


def _named(name: str, machines: Callable[[], dict[str, A.Dfa | A.Nfa]], conditions: dict[str, str], column: str = "name") -> None:
    """Words that each of some automata accepts."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        made = machines()
        names = F.array(*[F.when(accepted(m), n) for n, m in made.items()])
        return chain_words(spark, sf_dir).select(F.explode(names).alias(column), "word", "times").where(f"{column} is not null")

    QUERIES[name] = query
    ORACLE_SQL[name] = f"WITH {WORDS_SQL} " + " UNION ALL ".join(f"SELECT '{n}' AS {column}, word, times FROM words WHERE {c}" for n, c in conditions.items())


_MATCHES = {n: matches(p) for n, p in PATTERNS.items()}
_named("a01_regex_words", lambda: {n: lang(t) for n, t in REGEXES.items()}, _MATCHES)
_named("a02_position_automaton", lambda: {n: R.to_nfa(R.parse_regex(t), AB) for n, t in REGEXES.items()}, _MATCHES)
_named("a05_complement", lambda: {"complement": A.complement(lang("(a+b)*.a"), AB)}, {"complement": f"NOT {matches('[ab]*a')}"})


def _operations() -> dict[str, A.Dfa]:
    x, y = lang("(a+b)*.a"), lang("a.(a+b)*")
    return {"union": A.union(x, y), "intersect": A.intersect(x, y), "minus": A.minus(x, y), "concat": A.concat(x, y), "star": A.star(lang("a.b")), "reverse": A.reverse(lang("a.b.b"))}


_X, _Y = matches("[ab]*a"), matches("a[ab]*")
_named("a06_language_operations", _operations, {"union": f"({_X} OR {_Y})", "intersect": f"{_X} AND {_Y}", "minus": f"{_X} AND NOT {_Y}", "concat": matches("[ab]*aa[ab]*"), "star": matches("(ab)*"), "reverse": matches("bba")}, "operation")


def _visited(name: str, machine: Callable[[int], A.Dfa], start: bool) -> None:
    """How many states of the automata of a family the words lead to; k letters are looked back."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        out, words = None, cut(chain_words(spark, sf_dir))
        for k in range(1, LONGEST):
            arcs = machine(k).arcs

            def run(word: str, arcs=arcs) -> int:
                state = 0
                for x in word:
                    state = arcs[state][x]
                return state

            own = words.agg(F.lit(k).cast("long").alias("k"), F.count_distinct(F.udf(run, "int", useArrow=True)("word")).alias("states"), F.sum("times").alias("times"))
            out = own if out is None else out.unionByName(own)
        return out

    # a state is told by where the last letters were a; letters before the word are none. Before any letter, the subset
    # construction has a state of its own, which minimization merges with that of no a
    state = lambda k: f"right(lpad(word, {LONGEST + k}, 'b'), {k + 1})"
    own = lambda k: f"CASE WHEN word = '' THEN '' ELSE {state(k)} END" if start else state(k)
    QUERIES[name] = query
    ORACLE_SQL[name] = f"WITH {WORDS_SQL} " + " UNION ALL ".join(f"SELECT {k}::BIGINT AS k, count(DISTINCT {own(k)}) AS states, sum(times)::BIGINT AS times FROM words" for k in range(1, LONGEST))


_visited("a03_subset_construction", lambda k: A.determinize(R.to_nfa(R.parse_regex(f"(a+b)*.a.(a+b)^{k}"), AB), AB), True)
_visited("a04_minimal_automaton", lambda k: lang(f"(a+b)*.a.(a+b)^{k}"), False)


def _transitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The arcs of an automaton, and how many edges of the click graph each reads."""
    labels = ("click", "purchase", "signup", "view")
    arcs = E.transitions(spark, P.language("signup.(view+click)*.purchase", labels))
    edges = load_graph(spark, sf_dir, "click").edges.select(F.col("label").alias("sym"))
    return edges.join(F.broadcast(arcs), "sym").groupBy("state", "sym", "kind", "next").agg(F.count("*").alias("edges"))


QUERIES["a04_transition_table"] = _transitions
ORACLE_SQL["a04_transition_table"] = f"SELECT state, sym, 'label' AS kind, next, count(*) AS edges FROM ({GRAPH_SQL['click']}) JOIN (VALUES (0, 'signup', 1), (1, 'view', 1), (1, 'click', 1), (1, 'purchase', 2)) AS a(state, sym, next) ON sym = label GROUP BY ALL"

CONTAINED = [("a.b", "a._"), ("a*", "(a+b)*"), ("(a+b)*", "a*"), ("(a.b)*", "()+a.(b.a)*.b"), ("!", "a")]
_CONTAINED_PATTERNS = [("ab", "a[ab]"), ("a*", "[ab]*"), ("[ab]*", "a*"), ("(ab)*", "|a(ba)*b"), (None, "a")]


def _containment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of each pair whether one language contains the other, how many words are in the part, and how many only there."""
    out, words = None, cut(chain_words(spark, sf_dir))
    for p, w in CONTAINED:
        part, whole = lang(p), lang(w)
        own = words.select("times", accepted(part).alias("inside"), accepted(A.minus(part, whole)).alias("outside"))
        count = lambda c: F.coalesce(F.sum(F.when(F.col(c), F.col("times"))), F.lit(0)).cast("long").alias(c)
        own = own.agg(count("inside"), count("outside")).select(F.lit(p).alias("part"), F.lit(w).alias("whole"), F.lit(A.includes(whole, part)).alias("contained"), "inside", "outside")
        out = own if out is None else out.unionByName(own)
    return out


QUERIES["a07_containment"] = _containment
ORACLE_SQL["a07_containment"] = f"WITH {WORDS_SQL} " + " UNION ALL ".join(
    f"SELECT '{p}' AS part, '{w}' AS whole, {str((p, w) != ('(a+b)*', 'a*')).upper()} AS contained, coalesce(sum(times) FILTER ({matches(x)}), 0)::BIGINT AS inside, coalesce(sum(times) FILTER ({matches(x)} AND NOT {matches(y)}), 0)::BIGINT AS outside FROM words"
    for (p, w), (x, y) in zip(CONTAINED, _CONTAINED_PATTERNS, strict=True)
)


def _lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """By length, a language's number of words, and those among the chains' words, distinct and in all."""
    d = lang("(a+b)*.a.(a+b)")
    found = chain_words(spark, sf_dir).where(accepted(d)).groupBy(F.length("word").cast("long").alias("length")).agg(F.count("*").alias("seen"), F.sum("times").alias("times"))
    every = spark.createDataFrame(list(enumerate(A.counts_by_length(d, LONGEST))), "length long, words long")
    return every.join(found, "length", "left").select("length", "words", F.coalesce("seen", F.lit(0)).cast("long").alias("seen"), F.coalesce("times", F.lit(0)).cast("long").alias("times"))


QUERIES["a08_counts_by_length"] = _lengths
ORACLE_SQL["a08_counts_by_length"] = f"WITH {WORDS_SQL} SELECT i AS length, CASE WHEN i < 2 THEN 0 ELSE (1 << (i - 1)) END::BIGINT AS words, count(word) AS seen, coalesce(sum(times), 0)::BIGINT AS times FROM range({LONGEST + 1}) AS t(i) LEFT JOIN words ON length(word) = i AND {matches('[ab]*a[ab]')} GROUP BY i"


def _tests(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What an automaton tells of its language beside what the chains' words show of it."""
    out, words = None, cut(chain_words(spark, sf_dir))
    for n, t in REGEXES.items():
        d = lang(t)
        own = words.where(accepted(d)).agg(F.coalesce(F.sum(F.when(F.col("word") == "", F.col("times"))), F.lit(0)).cast("long").alias("epsilons"), F.coalesce(F.sum("times"), F.lit(0)).cast("long").alias("times"), F.max(F.length("word")).cast("long").alias("longest"))
        own = own.select(F.lit(n).alias("name"), F.lit(A.has_epsilon(d)).alias("has_epsilon"), F.lit(A.is_empty(d)).alias("empty"), F.lit(A.is_finite(d)).alias("finite"), "epsilons", "times", "longest")
        out = own if out is None else out.unionByName(own)
    return out


QUERIES["a09_language_tests"] = _tests
_FLAGS = {"star": (False, False, False), "power": (False, False, True), "plus": (False, False, False), "wild": (False, False, True), "empty": (False, True, True), "nothing": (True, False, True), "mixed": (True, False, False)}
ORACLE_SQL["a09_language_tests"] = f"WITH {WORDS_SQL} " + " UNION ALL ".join(
    f"SELECT '{n}' AS name, {e} AS has_epsilon, {m} AS empty, {f} AS finite, coalesce(sum(times) FILTER (word = ''), 0)::BIGINT AS epsilons, coalesce(sum(times), 0)::BIGINT AS times, max(length(word)) AS longest FROM words WHERE {_MATCHES[n]}"
    for n, (e, m, f) in _FLAGS.items()
)


def _folded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The symbols that an expression folds the events' types into, and their numbers."""
    symbols = P.fold_alphabet([R.parse_regex("_*.error._*.purchase")], ["view", "click", "purchase", "signup", "error"])
    named = [x for x in symbols if x != P.OTHER]
    fold = F.when(F.col("event_type").isin(*named), F.col("event_type")).otherwise(F.lit(P.OTHER))
    return load_table(spark, sf_dir, "events").groupBy(fold.alias("symbol")).agg(F.count("*").alias("events"))


QUERIES["a10_folded_alphabet"] = _folded
ORACLE_SQL["a10_folded_alphabet"] = f"SELECT CASE WHEN event_type IN ('error', 'purchase') THEN event_type ELSE '{P.OTHER}' END AS symbol, count(*) AS events FROM events GROUP BY 1"

_VIEW_ONLY = ("view.click.purchase.view.error", {"v1": "view.click", "v2": "purchase.view", "v3": "error"})


def _view_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The answers of a view-only rewriting, walked on the view graph alone."""
    s = P.setting(*_VIEW_ONLY)
    graph = load_graph(spark, sf_dir, "click")
    graph = Graph(graph.nodes, cut(graph.edges))
    moves = None
    for name, d in s.views.items():
        own = E.answer_unrolled(E.as_symbols(graph.edges, s.labels, E.symbols_of(d)), d, graph.nodes).select("src", F.lit(name).alias("sym"), "dst")
        moves = own if moves is None else moves.unionByName(own)
    return E.answer_unrolled(cut(moves), P.view_only(s), graph.nodes)


QUERIES["b01_view_only"] = _view_only
ORACLE_SQL["b01_view_only"] = answer_sql("click", P.language(_VIEW_ONLY[0], P.setting(*_VIEW_ONLY).labels), P.setting(*_VIEW_ONLY).labels)
