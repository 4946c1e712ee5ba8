"""SQL functions over expressions: scalar tests, table functions, and folding label sequences into states."""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, StringType

from pathviews.lang.automata import Dfa, shortest_word, words
from pathviews.lang.regex import RegexError, parse_regex
from pathviews.operators.tables import dfa_run
from pathviews.plans import rewriting as P


@lru_cache(maxsize=256)
def compiled(text: str, labels: tuple[str, ...] | None = None) -> Dfa:
    r = parse_regex(text)
    return P.language(r, labels or P.fold_alphabet([r]))


def accepts(text: str, labels: list[str]) -> bool | None:
    if text is None or labels is None:
        return None
    r = parse_regex(text)
    named = r.symbols()
    return compiled(text).accepts(x if x in named else P.OTHER for x in labels)


def regex_ok(text: str) -> bool | None:
    if text is None:
        return None
    try:
        parse_regex(text)
    except RegexError:
        return False
    return True


def shortest(text: str) -> str | None:
    w = None if text is None else shortest_word(compiled(text))
    return None if w is None else " ".join(w)


@lru_cache(maxsize=256)
def _setting(query: str, views: tuple[tuple[str, str], ...]) -> P.Setting:
    return P.setting(query, dict(views))


class LanguageWords:
    def eval(self, text: str, longest: int):
        for w in words(compiled(text), longest):
            yield " ".join(w), len(w)


class RewritingWords:
    def eval(self, query: str, views: dict, longest: int):
        for w in words(P.saturated(_setting(query, tuple(sorted(views.items())))), longest):
            yield (" ".join(w),)


class EligibleFactors:
    def eval(self, word: str, query: str, views: dict):
        for view, i, j, after in P.eligible_factors(tuple(word.split()), _setting(query, tuple(sorted(views.items())))):
            yield view, i, j, " ".join(after)


def register(spark: SparkSession) -> SparkSession:
    """Registers accepts, regex_ok, shortest_word and the table functions."""
    spark.udf.register("accepts", F.udf(accepts, BooleanType(), useArrow=True))
    spark.udf.register("regex_ok", F.udf(regex_ok, BooleanType(), useArrow=True))
    spark.udf.register("shortest_word", F.udf(shortest, StringType(), useArrow=True))
    spark.udtf.register("language_words", F.udtf(LanguageWords, returnType="word string, length int"))
    spark.udtf.register("rewriting_words", F.udtf(RewritingWords, returnType="word string"))
    spark.udtf.register("eligible_factors", F.udtf(EligibleFactors, returnType="view string, first int, stop int, after string"))
    return spark


def folded_states(turns: DataFrame, d: Dfa, chunk: int = 8) -> DataFrame:
    """As a fold of transition functions, which compose in any grouping: each chunk of a sequence becomes the array of
    states that every state leads to, and the chunks' arrays are composed in order."""
    n = len(d.arcs)
    from_each = F.array(*[F.lit(p) for p in range(-1, n)])
    moves = F.create_map(*[x for p, a in enumerate(d.arcs) for s, q in a.items() for x in (F.lit(f"{p} {s}"), F.lit(q))])
    rows = turns.select("conv_id", "turn", "role", F.floor(F.col("turn") / chunk).alias("c"))
    parts = rows.groupBy("conv_id", "c").agg(F.expr("transform(sort_array(collect_list(struct(turn, role))), x -> x.role)").alias("roles"))
    step = lambda f, s: F.transform(f, lambda p: F.coalesce(F.element_at(moves, F.concat_ws(" ", p.cast("string"), s)), F.lit(-1)))
    parts = parts.select("conv_id", "c", F.aggregate("roles", from_each, step).alias("f"))
    whole = parts.groupBy("conv_id").agg(F.expr("transform(sort_array(collect_list(struct(c, f))), x -> x.f)").alias("fs"))
    state = F.aggregate("fs", F.lit(0), lambda p, f: F.element_at(f, p + 2))
    return whole.select("conv_id", state.isin(*sorted(d.finals)).alias("accepted"))


__all__ = ["accepts", "compiled", "dfa_run", "folded_states", "register", "regex_ok", "shortest"]
