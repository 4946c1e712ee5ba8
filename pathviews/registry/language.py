"""Languages, transducers and rewritings: results as tables, checked against literals found by other means.

The literals come from brute force over all words up to a length (Python's own regular expressions), from the definition on
finite languages, or from the worked examples.
"""

from __future__ import annotations

import itertools
import random
import re
from collections.abc import Callable, Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.lang import automata as A
from pathviews.lang import regex as R
from pathviews.lang import transducer as T
from pathviews.operators.conjunctive import parse_crpq, rewrite_crpq
from pathviews.oracle import values_sql
from pathviews.plans import rewriting as P

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

EXAMPLE = "R.S.R.S + S.R.S.R + R.S.R.R.S.R + S.S + S.R.S.R.S + S.S.S"
EXAMPLE_VIEW = {"m": "R.S.R + S"}
EXAMPLE_WORDS = {tuple(w) for w in ("RSRS", "SRSR", "RSRRSR", "SS", "SRSRS", "SSS")}
EXAMPLE_VIEW_WORDS = {"m": {tuple("RSR"), ("S",)}}
REDUNDANT = ("R1.R2 + R2^5", {"v1": "R1", "v2": "R2^5"})
PAIRED = ("a.S.b + a.T.b + c.S.d + c.T.d + a.S.d", {"m": "S + T"})
SEVERAL = ("S.x + S.y + T.x", {"v1": "S + T", "v2": "x + y", "v3": "S.x + T.x", "v4": "S.y"})
AB = ("a", "b")


def brute_words(text: str, labels: tuple[str, ...], longest: int) -> set[tuple[str, ...]]:
    """All words up to a length, by matching every one with Python's regular expressions."""
    codes = {x: chr(97 + i) for i, x in enumerate(labels)}

    def render(r: R.Regex) -> str:
        match r.kind:
            case "empty":
                return "(?!)"
            case "epsilon":
                return ""
            case "symbol":
                return codes[r.symbol]
            case "any":
                return "[" + "".join(codes.values()) + "]"
            case "cat":
                return "".join(f"(?:{render(p)})" for p in r.parts)
            case "alt":
                return "(?:" + "|".join(render(p) for p in r.parts) + ")"
            case _:
                return f"(?:{render(r.parts[0])})*"

    pattern = re.compile(render(R.parse_regex(text)))
    return {w for n in range(longest + 1) for w in itertools.product(labels, repeat=n) if pattern.fullmatch("".join(codes[x] for x in w))}


def _table(spark: SparkSession, columns: list[str], kinds: str, rows: Iterable[tuple]) -> DataFrame:
    schema = ", ".join(f"{c} {k}" for c, k in zip(columns, kinds.split(), strict=True))
    return spark.createDataFrame(list(rows), schema)


def register(name: str, columns: list[str], kinds: str, made: Callable[[], Iterable[tuple]], expected: Callable[[], Iterable[tuple]] | None = None) -> None:
    QUERIES[name] = lambda spark, sf_dir: _table(spark, columns, kinds, made())
    if expected is not None:
        casts = {c: {"bigint": "BIGINT", "boolean": "BOOLEAN", "string": "VARCHAR", "double": "DOUBLE"}[k] for c, k in zip(columns, kinds.split(), strict=True)}
        ORACLE_SQL[name] = values_sql(columns, list(expected()), casts)


def _text(words: Iterable[tuple[str, ...]]) -> list[tuple]:
    return [(" ".join(w), len(w)) for w in sorted(words)]


def words_row(name: str, made: Callable[[], A.Dfa], expected: Callable[[], Iterable[tuple[str, ...]]], longest: int) -> None:
    register(name, ["word", "length"], "string bigint", lambda: _text(A.words(made(), longest)), lambda: _text(expected()))


def lang(text: str, labels: tuple[str, ...] = AB) -> A.Dfa:
    return P.language(text, labels)


# transducers
_AB_VIEW = {"m": lang("a.b").nfa()}
register("r01_transducer", ["operation", "word"], "string string", lambda: [("inverse", " ".join(w)) for w in T.replacement_transducer(_AB_VIEW, AB).inverse().outputs(("m", "m"))] + [("composed", " ".join(w)) for w in T.compose(T.replacement_transducer(_AB_VIEW, AB), T.expansion_transducer(_AB_VIEW, AB)).outputs(tuple("abab"))], lambda: [("inverse", "a b a b"), ("composed", "a b a b")])
register("r02_replacement", ["word"], "string", lambda: [(" ".join(w),) for w in T.replacement_transducer(_AB_VIEW, AB).outputs(tuple("abab"))], lambda: [("a b a b",), ("m a b",), ("a b m",), ("m m",)])
_TWO = {"v": lang("a.b").nfa(), "w": lang("b.a+b").nfa()}
register("r03_replacement_by_several", ["word"], "string", lambda: [(" ".join(w),) for w in T.replacement_transducer(_TWO, AB).outputs(tuple("aba"))], lambda: [("a b a",), ("v a",), ("a w",), ("a w a",)])


def _image_readings() -> list[tuple]:
    t, n = T.replacement_transducer(_AB_VIEW, AB), lang("(a+b)*.b")
    image = t.image(n)
    out = []
    for k in range(5):
        for w in itertools.product((*AB, "m"), repeat=k):
            full = tuple(itertools.chain.from_iterable(("a", "b") if x == "m" else (x,) for x in w))
            out.append((image.accepts(w), n.accepts(full)))
    return [(len(out), sum(a != b for a, b in out))]


register("r04_image_readings", ["words", "differences"], "bigint bigint", _image_readings, lambda: [(sum(3**k for k in range(5)), 0)])
words_row("r05_expansion", lambda: A.determinize(P.expand(A.from_words([("m", "m"), ("S", "m", "S")], ("R", "S", "m")), P.setting(EXAMPLE, EXAMPLE_VIEW)), ("R", "S")), lambda: EXAMPLE_WORDS, 6)
words_row("r06_single_expansion", lambda: A.determinize(P.expand_one(A.from_words([("m", "m"), ("S", "m", "S")], ("R", "S", "m")), P.setting(EXAMPLE, EXAMPLE_VIEW)), ("R", "S", "m")), lambda: [("m", "S"), ("S", "m"), ("m", "R", "S", "R"), ("R", "S", "R", "m"), ("S", "S", "S"), ("S", "R", "S", "R", "S")], 6)


def _hole() -> tuple[P.Setting, A.Dfa]:
    s = P.setting(*PAIRED)
    return s, P.one_hole(P.contained(s), s, "m")


words_row("r07_one_hole", lambda: _hole()[1], lambda: [("a", P.HOLE, "b"), ("c", P.HOLE, "d")], 4)
register("r08_contexts", ["side", "word"], "string string", lambda: [(side, " ".join(w)) for side, f in (("left", P.left_contexts), ("right", P.right_contexts)) for w in A.words(f(_hole()[1], _hole()[0]), 3)], lambda: [("left", "a"), ("left", "c"), ("right", "b"), ("right", "d")])
words_row("r09_delimited", lambda: P.delimited(P.setting("a.b + b.a.b", {"v": "a.b", "w": "b"})).query, lambda: [tuple("$ab$"), tuple("$b$$ab$")], 8)
words_row("r10_erased", lambda: A.determinize(T.erasing_transducer(("$",), AB).image(P.delimited(P.setting("a.b + b.a.b + a.a", {"v": "a.b", "w": "b"})).query), AB), lambda: [tuple("ab"), tuple("bab")], 8)

# rewritings
words_row("m01_contained", lambda: P.contained(P.setting(EXAMPLE, EXAMPLE_VIEW)), lambda: EXAMPLE_WORDS | {tuple(w) for w in ("mm", "mS", "Sm", "SmS")} | {("m", *"RSR"), (*"RSR", "m")}, 6)
words_row("b02_alphabet_restricted", lambda: P.alphabet_restricted(P.setting(*REDUNDANT), ("R2",)), lambda: [("v1", "R2"), ("v2",), ("R2",) * 5], 6)
register("b03_alphabet_search", ["strategy", "best", "minimal", "tried"], "string string string bigint", lambda: [(how, " ".join(b), "|".join(" ".join(m) for m in ms), n) for how in ("levelwise", "brute") for b, ms, n in [P.search_alphabet(P.setting(*REDUNDANT), strategy=how)]], lambda: [("levelwise", "R2", "R2", 3), ("brute", "R2", "R2", 4)])
words_row("b04_exhausted", lambda: P.exhausted(P.setting(EXAMPLE, EXAMPLE_VIEW)), lambda: [("m", "m")], 6)
words_row("b05_identity", lambda: P.identity(P.setting(EXAMPLE, EXAMPLE_VIEW)), lambda: EXAMPLE_WORDS, 6)
_CASES = {"example": (EXAMPLE, EXAMPLE_VIEW), "redundant": REDUNDANT, "paired": PAIRED, "several": SEVERAL}


def _flags(test: Callable[[A.Dfa, P.Setting], bool]) -> list[tuple]:
    return [(case, name, test(P.METHODS[name](P.setting(*given)), P.setting(*given))) for case, given in _CASES.items() for name in ("view_only", "exhausted", "saturated", "identity")]


register("m02_is_rewriting", ["sample", "method", "flag"], "string string boolean", lambda: _flags(P.is_rewriting), lambda: [(c, m, True) for c in _CASES for m in ("view_only", "exhausted", "saturated", "identity")])
register("m03_is_exact", ["sample", "method", "flag"], "string string boolean", lambda: _flags(P.is_exact), lambda: [(c, m, {"example": m in ("saturated", "identity"), "redundant": m in ("exhausted", "saturated", "identity"), "paired": m in ("saturated", "identity"), "several": True}[c]) for c in _CASES for m in ("view_only", "exhausted", "saturated", "identity")])
register("m04_no_view_factor", ["sample", "method", "flag"], "string string boolean", lambda: _flags(P.is_unrestricted_maximal), lambda: [(c, m, m in ("view_only", "exhausted") or (m == "saturated" and c == "redundant")) for c in _CASES for m in ("view_only", "exhausted", "saturated", "identity")])
register("m05_is_saturated", ["sample", "method", "flag"], "string string boolean", lambda: _flags(P.is_saturated), lambda: [(c, m, m != "identity") for c in _CASES for m in ("view_only", "exhausted", "saturated", "identity")])


def _orders() -> list[tuple]:
    s = P.Setting(lang("R^4", ("R",)), {"m": lang("R.R", ("R",))}, ("R",))
    x, y = A.from_words([("m", "R", "R"), ("m", "m"), ("R",) * 4], ("R", "m")), A.from_words([("m", "m"), ("R",) * 4], ("R", "m"))
    z = A.from_words([("m", "m")], ("R", "m"))
    return [("three two", P.precedes(x, y, s), P.precedes(y, x, s), P.order_equivalent(x, y, s)), ("two one", P.precedes(y, z, s), P.precedes(z, y, s), P.order_equivalent(y, z, s))]


register("m06_order", ["pair", "forward", "backward", "equivalent"], "string boolean boolean boolean", _orders, lambda: [("three two", True, True, True), ("two one", True, False, False)])
words_row("m07_saturated_example", lambda: P.saturated(P.setting(EXAMPLE, EXAMPLE_VIEW)), lambda: P.saturated_by_words(EXAMPLE_WORDS, EXAMPLE_VIEW_WORDS), 6)
words_row("m08_saturated_paired", lambda: P.saturated(P.setting(*PAIRED), "paired"), lambda: [tuple("amb"), tuple("cmd"), tuple("aSd")], 4)
words_row("m09_saturated_split", lambda: P.saturated(P.setting(*PAIRED), "split"), lambda: [tuple("amb"), tuple("cmd")], 4)
words_row("m10_single_language", lambda: P.saturated(P.setting("a.a.a", {"m": "a.a"})), lambda: P.saturated_by_words({("a",) * 3}, {"m": {("a", "a")}}), 4)
words_row("m11_word_level", lambda: A.from_words(P.saturated_by_words({("S", "x"), ("S", "y"), ("T", "x")}, {"v1": {("S",), ("T",)}, "v2": {("x",), ("y",)}, "v3": {("S", "x"), ("T", "x")}, "v4": {("S", "y")}})), lambda: [("v3",), ("v4",), ("v1", "x"), ("S", "v2")], 4)
register("m12_eligible_factors", ["view", "start", "finish", "after"], "string bigint bigint string", lambda: [(v, i, j, " ".join(w)) for v, i, j, w in P.eligible_factors(tuple("SRSRS"), P.setting(EXAMPLE, EXAMPLE_VIEW))], lambda: [("m", 1, 4, "S m S")])


def _properties() -> list[tuple]:
    cases = {"view_only": ("w01", P.setting("r1.r2.r3", {"v1": "r1", "v2": "r3"})), "alphabet_restricted": ("redundant", P.setting(*REDUNDANT)), "exhausted": ("example", P.setting(EXAMPLE, EXAMPLE_VIEW)), "saturated": ("example", P.setting(EXAMPLE, EXAMPLE_VIEW))}
    return [(r["method"], r["saturated"], r["exact"]) for m, (_, s) in cases.items() for r in P.compare(s) if r["method"] == m]


_PROPERTY_TABLE = [("view_only", True, False), ("alphabet_restricted", False, True), ("exhausted", True, False), ("saturated", True, True)]
register("m13_property_table", ["method", "saturated", "exact"], "string boolean boolean", _properties, lambda: _PROPERTY_TABLE)
register("c01_method_flags", ["method", "saturated", "exact"], "string boolean boolean", _properties, lambda: _PROPERTY_TABLE)
register("m14_reduction", ["sample", "view_only_exact", "erased_equal", "delimited_exhausted_exact"], "string boolean boolean boolean", lambda: [(n, *P.reduction(P.setting(q, v)).values()) for n, (q, v) in {"plain": ("a.b + b.a", {"v": "a.b + b.a"}), "gap": ("R.R.R.R + R.T.R.R + R.S.R + R.S.R.R", {"v1": "R", "v2": "R.S", "v3": "R.R + R.T + R.S"})}.items()], lambda: [("plain", True, True, True), ("gap", True, True, False)])


def _conjunctive() -> list[tuple]:
    q = parse_crpq("Q(c, s) :- c <placed.contains> p, p <sold_by> s, s <based_in.in_region> r")
    made = rewrite_crpq(q, {"e1": R.parse_regex("placed.contains"), "e2": R.parse_regex("based_in")})
    return [(str(a.regex), " ".join(w)) for a, (d, _) in made.items() for w in A.words(d, 4)]


register("m15_conjunctive_rewriting", ["atom", "word"], "string string", _conjunctive, lambda: [("placed.contains", "e1"), ("sold_by", "sold_by"), ("based_in.in_region", "e2 in_region")])


def _trims() -> list[tuple]:
    s = P.setting("_*.error._*.purchase", {"v1": "_*.error"})
    d = P.saturated(s)
    t = P.trim(d, s)
    arcs = lambda d: sum(x in s.labels for a in d.arcs for x in a)
    return [("saturated", P.is_exact(d, s), P.is_saturated(d, s), arcs(d)), ("trimmed", P.is_exact(t, s), P.is_saturated(t, s), arcs(t))]


register("x01_trim", ["rewriting", "exact", "saturated", "label_arcs"], "string boolean boolean bigint", _trims, lambda: [("saturated", True, True, 6), ("trimmed", True, True, 4)])
register("x02_budget", ["budget", "method", "exact"], "bigint string boolean", lambda: [(b, m, P.is_exact(d, P.setting("(a+b)*.a.(a+b)^4", {"v1": "a.(a+b)"}))) for b in (50_000, 20) for m, d, _ in [P.rewrite("(a+b)*.a.(a+b)^4", {"v1": "a.(a+b)"}, budget=b)]], lambda: [(50_000, "saturated", True), (20, "identity", True)])

# measures of construction
register("c02_stage_sizes", ["stage", "states", "arcs"], "string bigint bigint", lambda: P.stage_sizes(P.setting(EXAMPLE, EXAMPLE_VIEW)))


def _leftovers() -> list[tuple]:
    out = []
    for name in ("saturated", "exhausted", "identity"):
        s = P.setting(EXAMPLE, EXAMPLE_VIEW)
        d = P.METHODS[name](s)
        counts = [sum(x in s.labels for x in w) for w in A.words(d, 6)]
        out.append((name, min(counts), sum(counts) / len(counts), sum(x in s.labels for a in d.arcs for x in a)))
    return out


def residual_arcs(found: set[tuple[str, ...]]) -> list[tuple[int, str, int]]:
    """Arcs of the least automaton of a finite language, by its residuals, numbered breadth-first by symbol: written apart
    from the automata of the engine, to check them against."""
    numbers, queue, arcs = {frozenset(found): 0}, [frozenset(found)], []
    for own in queue:
        for symbol in sorted({w[0] for w in own if w}):
            rest = frozenset(w[1:] for w in own if w and w[0] == symbol)
            if rest not in numbers:
                numbers[rest] = len(numbers)
                queue.append(rest)
            arcs.append((numbers[own], symbol, numbers[rest]))
    return arcs


def _leftovers_by_words() -> list[tuple]:
    """The same from sets of words: the saturated rewriting by its definition, the exhausted one by collapsing all factors."""
    collapsed, stack = set(EXAMPLE_WORDS), list(EXAMPLE_WORDS)
    while stack:
        w = stack.pop()
        for name, own in EXAMPLE_VIEW_WORDS.items():
            for v in own:
                for i in range(len(w) - len(v) + 1):
                    to = (*w[:i], name, *w[i + len(v) :])
                    if w[i : i + len(v)] == v and to not in collapsed:
                        collapsed.add(to)
                        stack.append(to)
    fits = lambda w: all(x in EXAMPLE_WORDS for x in _expansions(w))
    whole = {w for w in collapsed if fits(w)}
    factors = {v for own in EXAMPLE_VIEW_WORDS.values() for v in own}
    exhausted = {w for w in whole if not any(w[i : i + len(v)] == v for v in factors for i in range(len(w) - len(v) + 1))}
    out = []
    for name, found in (("saturated", P.saturated_by_words(EXAMPLE_WORDS, EXAMPLE_VIEW_WORDS)), ("exhausted", exhausted), ("identity", EXAMPLE_WORDS)):
        counts = [sum(x not in EXAMPLE_VIEW_WORDS for x in w) for w in found]
        out.append((name, min(counts), sum(counts) / len(counts), sum(x not in EXAMPLE_VIEW_WORDS for _, x, _ in residual_arcs(found))))
    return out


def _expansions(word: tuple[str, ...]) -> set[tuple[str, ...]]:
    out: set[tuple[str, ...]] = {()}
    for x in word:
        out = {(*w, *v) for w in out for v in EXAMPLE_VIEW_WORDS.get(x, {(x,)})}
    return out


register("c06_leftover_labels", ["method", "least", "mean", "label_arcs"], "string bigint double bigint", _leftovers, _leftovers_by_words)


def _minimal_size(found: set[tuple[str, ...]]) -> tuple[int, int]:
    arcs = residual_arcs(found)
    return 1 + max((q for _, _, q in arcs), default=0), len(arcs)


def _contained_words() -> set[tuple[str, ...]]:
    """Words over labels and views all of whose expansions are in the example's query, by collapsing factors in all ways."""
    seen, stack = set(EXAMPLE_WORDS), list(EXAMPLE_WORDS)
    while stack:
        w = stack.pop()
        for name, own in EXAMPLE_VIEW_WORDS.items():
            for v in own:
                for i in range(len(w) - len(v) + 1):
                    to = (*w[:i], name, *w[i + len(v) :])
                    if w[i : i + len(v)] == v and to not in seen:
                        seen.add(to)
                        stack.append(to)
    return {w for w in seen if _expansions(w) <= EXAMPLE_WORDS}


register(
    "c02_least_stages", ["stage", "states", "arcs"], "string bigint bigint",
    lambda: [r for r in P.stage_sizes(P.setting(EXAMPLE, EXAMPLE_VIEW)) if r[0] in ("query", "contained", "saturated")],
    lambda: [(n, *_minimal_size(w)) for n, w in (("query", EXAMPLE_WORDS), ("contained", _contained_words()), ("saturated", P.saturated_by_words(EXAMPLE_WORDS, EXAMPLE_VIEW_WORDS)))],
)


HARD = [(1, 4, 3), (2, 8, 8), (3, 16, 12), (4, 32, 21), (5, 64, 38)]


def _growth() -> list[tuple]:
    return [(k, len(s.query.arcs), len(P.saturated(s).arcs)) for k in range(1, 6) for s in [P.setting(f"(a+b)*.a.(a+b)^{k}", {"v1": "a.(a+b)"})]]


register("c11_hard_growth", ["k", "query_states", "saturated_states"], "bigint bigint bigint", _growth, lambda: HARD)
register("w18_hard_family", ["k", "query_states", "saturated_states"], "bigint bigint bigint", _growth, lambda: HARD)
words_row("w01l_hundred_labels", lambda: P.saturated(P.setting(".".join(f"r{i}" for i in range(1, 101)), {"v1": ".".join(f"r{i}" for i in range(1, 50)), "v2": ".".join(f"r{i}" for i in range(51, 101))})), lambda: [("v1", "r50", "v2")], 5)
register("w15_label_subsets", ["sample", "best", "tried"], "string string bigint", lambda: [(n, " ".join(b), t) for n, g in {"w01": ("placed.contains.sold_by.based_in.in_region", {"v1": "placed.contains", "v2": "based_in.in_region"}), "w02": ("signup.view + view^5", {"v1": "signup", "v2": "view^5"})}.items() for b, _, t in [P.search_alphabet(P.setting(*g))]], lambda: [("w01", "sold_by", 1 + 5 + 6 + 4 + 1), ("w02", "view", 3)])


def _random_settings(seed: int, n: int) -> Iterator[tuple[set, dict]]:
    rng = random.Random(seed)
    word = lambda most: tuple(rng.choice("ST") for _ in range(rng.randint(1, most)))
    for _ in range(n):
        yield {word(4) for _ in range(rng.randint(1, 5))}, {f"v{j}": {word(3) for _ in range(rng.randint(1, 2))} for j in range(rng.randint(1, 3))}


def _setting_of(words: set, views: dict) -> P.Setting:
    show = lambda ws: " + ".join(".".join(w) for w in sorted(ws))
    labels = ("S", "T")
    return P.Setting(P.language(show(words), labels), {n: P.language(show(v), labels) for n, v in views.items()}, labels)


def rates(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Checks random finite cases, many per task: by definition, and how often the shortcuts of the theory fail."""
    for batch in batches:
        rows = []
        for seed in batch["seed"]:
            for words, views in _random_settings(int(seed), 25):
                s = _setting_of(words, views)
                d, e = P.saturated(s), P.exhausted(s)
                exact = P.is_exact(e, s)
                r = P.reduction(s)
                rows.append((1, int(set(A.words(d, 6)) != P.saturated_by_words(words, views)), int(not P.is_exact(P.saturated(s, "split"), s)), int(exact and not A.equivalent(d, e)), int(not A.includes(d, e)), int(r["delimited_exhausted_exact"] and r["erased_equal"] and not r["view_only_exact"]), int(r["view_only_exact"] and not r["delimited_exhausted_exact"])))
        yield pd.DataFrame(rows, columns=["cases", "wrong", "split_inexact", "exact_but_different", "not_included", "reduction_if_fails", "reduction_only_if_fails"])


def _rates(spark: SparkSession, sf_dir: str) -> DataFrame:
    names = ["cases", "wrong", "split_inexact", "exact_but_different", "not_included", "reduction_if_fails", "reduction_only_if_fails"]
    found = spark.range(0, 16, 1, 8).withColumnRenamed("id", "seed").mapInPandas(rates, ", ".join(f"{n} long" for n in names))
    return found.groupBy().sum(*names).toDF(*names)


QUERIES["c12_rates_of_random_cases"] = _rates
QUERIES["w14_random_reductions"] = lambda spark, sf_dir: _rates(spark, sf_dir).select("cases", "reduction_if_fails")
ORACLE_SQL["w14_random_reductions"] = values_sql(["cases", "reduction_if_fails"], [(400, 0)], {"cases": "BIGINT", "reduction_if_fails": "BIGINT"})


def build_rewritings(jobs: DataFrame) -> DataFrame:
    """Many rewritings at once, one job (id, query, views as a map) a row, spread over the executors; returns their arcs."""

    def work(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for job, query, views in zip(batch["id"], batch["query"], batch["views"], strict=True):
                method, d, _ = P.rewrite(query, dict(views))
                rows += [(job, method, p, x, q, q in d.finals) for p, a in enumerate(d.arcs) for x, q in a.items()]
            yield pd.DataFrame(rows, columns=["id", "method", "state", "sym", "next", "next_final"])

    return jobs.mapInPandas(work, "id long, method string, state int, sym string, next int, next_final boolean")


def _many(spark: SparkSession, sf_dir: str) -> DataFrame:
    jobs = spark.createDataFrame([(i, q, v) for i, (q, v) in enumerate(_CASES.values())], "id long, query string, views map<string,string>")
    return build_rewritings(jobs.repartition(4)).groupBy("id", "method").count().withColumnRenamed("count", "arcs")


QUERIES["c10_many_rewritings"] = _many


#: Random expressions of so many symbols each, and how many of each size.
GROWTH_SIZES, GROWTH_CASES = (6, 10, 14, 18), 400


def random_expression(rng: random.Random, size: int, labels: str = "ab") -> str:
    """An expression with ``size`` symbols: split at random into parts that are joined, united or repeated."""
    if size == 1:
        return rng.choice(labels)
    left = rng.randint(1, size - 1)
    a, b = random_expression(rng, left, labels), random_expression(rng, size - left, labels)
    body = f"({a}).({b})" if rng.random() < 0.6 else f"({a}) + ({b})"
    return f"({body})*" if rng.random() < 0.25 else body


def growth(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """States of each random expression's position automaton and of its subset construction, and the seconds both took."""
    import time

    from pathviews.lang.regex import parse_regex, to_nfa

    for batch in batches:
        rows = []
        for size, case in zip(batch["size"], batch["case"], strict=True):
            text = random_expression(random.Random(int(size) * 100_003 + int(case)), int(size))
            began = time.perf_counter()
            n = to_nfa(parse_regex(text), ("a", "b"))
            d = A.determinize(n, ("a", "b"))
            rows.append((int(size), len(n.arcs), len(d.arcs), len(A.minimize(d).arcs), time.perf_counter() - began))
        yield pd.DataFrame(rows, columns=["size", "nfa", "dfa", "least", "seconds"])


def _random_growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per size of random expression: mean states, share whose subset construction at least equals (or triples) the
    position automaton, the chance per step p that would explain the former, its cube, and seconds a construction."""
    jobs = spark.range(0, GROWTH_CASES * len(GROWTH_SIZES), 1, 8).select((F.col("id") % GROWTH_CASES).alias("case"), F.element_at(F.array(*map(F.lit, GROWTH_SIZES)), (F.floor(F.col("id") / GROWTH_CASES) + 1).cast("int")).alias("size"))
    made = jobs.mapInPandas(growth, "size long, nfa long, dfa long, least long, seconds double")
    return made.groupBy("size").agg(
        F.count("*").alias("cases"), F.avg("nfa").alias("mean_nfa"), F.avg("dfa").alias("mean_dfa"), F.avg("least").alias("mean_least"),
        F.avg((F.col("dfa") > F.col("nfa")).cast("double")).alias("share_grown"), F.avg((F.col("dfa") >= 3 * F.col("nfa")).cast("double")).alias("share_threefold"),
        F.pow(F.avg((F.col("dfa") > F.col("nfa")).cast("double")), F.lit(3)).alias("share_grown_cubed"), F.avg("seconds").alias("mean_seconds"),
    )


QUERIES["c10_random_growth"] = _random_growth
