"""Mixing sources to target weights by temperature.

Each source's share of tokens is raised to an exponent and normalised. The exponent is bisected (by a grid of exponents
at a time, one pass over the per-source totals for each grid) until the mixture reaches a target entropy or a source
would be repeated more often than allowed, whichever comes first on the way from 1 (the corpus as it is) to 0 (all
sources alike). The token budget is the least that shows every source once in full, so nothing is dropped: a source with
weight w and n tokens is shown w * budget / n >= 1 times. Whole rounds are permutations of all its documents; the last,
partial round is a prefix of a permutation of blocks of documents, and of documents within the block where the
source's budget ends. A source's blocks are dealt by a hash, so a source that holds a third of all rows is no hot key.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pathviews.llm.common import documents, written

#: Share of the greatest possible entropy to reach, and the most that any source may be repeated.
ENTROPY_SHARE = 0.9999
REPEAT_LIMIT = 1.5
BLOCK_DOCS = 256
WHITE = r"[\t\n\x0B\f\r ]+"
#: Hexadecimal digits of a block's place in the permutation by which blocks are summed up before they are ordered.
PREFIX = 3
SEED = 17
GRID = 32
PASSES = 5


def tokens(text: str = "text") -> F.Column:
    """White-space words of a text; null has none."""
    return F.coalesce(F.size(F.filter(F.split(F.col(text), WHITE), lambda x: x != "")), F.lit(0)).cast("long")


def source_totals(docs: DataFrame, source: str, weight: str) -> DataFrame:
    return docs.groupBy(source).agg(F.sum(weight).alias("tokens"), F.count("*").alias("docs"))


def measures(totals: DataFrame, exponents: list[float]) -> list[tuple[float, float, float]]:
    """(exponent, entropy share, most repeats) of the mixture at each exponent; sources without tokens don't count."""
    live = totals.where("tokens > 0")
    whole = live.agg(F.sum("tokens").alias("whole"), F.count("*").alias("n"))
    p = F.col("tokens") / F.col("whole")
    sums = []
    for i, e in enumerate(exponents):
        # w = p^e / z; entropy = log z - e * sum(p^e log p) / z; repeats of a source = w / p over the least w / p
        sums += [F.sum(F.pow(p, F.lit(e))).alias(f"z{i}"), F.sum(F.pow(p, F.lit(e)) * F.log(p)).alias(f"s{i}"), F.max(F.pow(p, F.lit(e - 1))).alias(f"hi{i}"), F.min(F.pow(p, F.lit(e - 1))).alias(f"lo{i}")]
    r = live.crossJoin(F.broadcast(whole)).agg(F.max("n").alias("n"), *sums).first()  # one row of totals, not a product
    if not r["n"]:
        return [(e, 1.0, 1.0) for e in exponents]
    top = math.log(r["n"]) or 1.0
    return [(e, (math.log(r[f"z{i}"]) - e * r[f"s{i}"] / r[f"z{i}"]) / top if r["n"] > 1 else 1.0, r[f"hi{i}"] / r[f"lo{i}"]) for i, e in enumerate(exponents)]


def bisected_exponent(totals: DataFrame, entropy_share: float = ENTROPY_SHARE, repeat_limit: float = REPEAT_LIMIT) -> float:
    """The largest exponent in 0 .. 1 that reaches the entropy, but not below the least that keeps the repetition limit.

    Entropy falls and repetition falls as the exponent grows, so both are bracketed by the same halving of a grid.
    """
    enough, allowed = 0.0, 1.0
    for want in ("entropy", "repeats"):
        low, high = 0.0, 1.0
        for _ in range(PASSES):
            at = [low + (high - low) * i / GRID for i in range(GRID + 1)]
            found = measures(totals, at)
            # the flag is true up to some exponent for entropy, from some exponent on for repeats
            good = [s >= entropy_share - 1e-12 if want == "entropy" else r <= repeat_limit + 1e-12 for _, s, r in found]
            if want == "entropy":
                k = max((i for i, g in enumerate(good) if g), default=0)
                low, high = at[k], at[min(k + 1, GRID)]
                enough = low
            else:
                k = min((i for i, g in enumerate(good) if g), default=GRID)
                low, high = at[max(k - 1, 0)], at[k]
                allowed = high
            if low == high:
                break
    return max(enough, allowed)


def weights(totals: DataFrame, exponent: float) -> DataFrame:
    """source, tokens, docs, weight, repeats: with the budget that shows each source in full at least once."""
    live = totals.where("tokens > 0")
    whole = live.agg(F.sum("tokens").alias("whole"))
    w = live.crossJoin(F.broadcast(whole)).withColumn("raw", F.pow(F.col("tokens") / F.col("whole"), F.lit(exponent)))
    z = w.agg(F.sum("raw").alias("z"), F.max(F.col("tokens") / F.col("raw")).alias("scale"))
    w = w.crossJoin(F.broadcast(z))
    return w.select(*[c for c in totals.columns], (F.col("raw") / F.col("z")).alias("weight"), F.greatest(F.lit(1.0), F.col("raw") * F.col("scale") / F.col("tokens")).alias("repeats"))


def _order(*parts: F.Column) -> F.Column:
    """A place in a permutation: a digest, in hexadecimal, that any engine can form."""
    return F.md5(F.concat_ws("|", F.lit(str(SEED)), *(F.coalesce(p.cast("string"), F.lit("null")) for p in parts)))


def _number(place: F.Column) -> F.Column:
    return F.conv(F.substring(place, 1, 12), 16, 10).cast("long")


def schedule(docs: DataFrame, id_col: str = "doc_id", source: str = "source", entropy_share: float = ENTROPY_SHARE, repeat_limit: float = REPEAT_LIMIT) -> DataFrame:
    """One row per showing of a document: id, source, tokens, round, block, position, weight, repeats.

    Null sources are one source of their own. Documents without words are shown once per whole round; a source with no
    word at all has weight 0 and is shown once. Repeated rows are shown once each. Null ids are shown like others, ties
    in the permutation fall by the id. An empty table gives no row. Position orders a block's showings.
    """
    base = docs.select(F.col(id_col).alias("id"), F.col(source).alias("source"), tokens().alias("tokens"))
    base = written(base)
    totals = written(source_totals(base, "source", "tokens"))
    exponent = bisected_exponent(totals, entropy_share, repeat_limit)
    plan = written(weights(totals, exponent).select(F.col("source").alias("plan_source"), "docs", F.col("tokens").alias("source_tokens"), "weight", "repeats"))
    blocks = F.greatest(F.lit(1), F.ceil(F.col("docs") / BLOCK_DOCS)).cast("long")
    dealt = base.join(plan, F.col("source").eqNullSafe(F.col("plan_source")), "left")
    dealt = dealt.select("id", "source", "tokens", F.coalesce("weight", F.lit(0.0)).alias("weight"), F.coalesce("repeats", F.lit(1.0)).alias("repeats"), F.coalesce(F.pmod(_number(_order(F.col("id"))), blocks), F.lit(0)).alias("block"))
    whole = dealt.withColumn("round", F.explode(F.sequence(F.lit(0), F.floor(F.col("repeats") + 1e-9).cast("int") - 1)))
    # the partial round: whole blocks in hash order while the budget lasts, then documents of one block
    # budgets are whole tokens, so all engines and orders of summation agree
    part = F.greatest(F.lit(0.0), F.col("repeats") - F.floor(F.col("repeats") + 1e-9))
    per_block = dealt.groupBy("source", "block").agg(F.sum("tokens").alias("block_tokens"), F.max("repeats").alias("repeats"))
    per_block = per_block.join(plan.select("plan_source", "source_tokens"), F.col("source").eqNullSafe(F.col("plan_source")))
    per_block = per_block.select("source", "block", "block_tokens", F.floor(part * F.col("source_tokens")).cast("long").alias("budget"))
    # blocks are summed up by the beginning of their place first, so no task orders all blocks of a large source
    per_block = written(per_block.withColumn("place", _order(F.lit("block"), F.col("block"))).withColumn("part", F.substring("place", 1, PREFIX)))
    sums = per_block.groupBy("source", "part").agg(F.sum("block_tokens").alias("part_tokens"))
    earlier = W.partitionBy("source").orderBy("part").rowsBetween(W.unboundedPreceding, -1)  # 16 ** PREFIX rows a source at most
    sums = sums.select(F.col("source").alias("sum_source"), F.col("part").alias("sum_part"), F.coalesce(F.sum("part_tokens").over(earlier), F.lit(0)).alias("ahead"))
    within = W.partitionBy("source", "part").orderBy("place", "block").rowsBetween(W.unboundedPreceding, -1)
    per_block = per_block.join(sums, F.col("source").eqNullSafe(F.col("sum_source")) & (F.col("part") == F.col("sum_part")))
    left = per_block.withColumn("left", F.col("budget") - F.col("ahead") - F.coalesce(F.sum("block_tokens").over(within), F.lit(0))).where("left > 0")
    last = dealt.join(left.select(F.col("source").alias("s"), F.col("block").alias("b"), "left"), F.col("source").eqNullSafe(F.col("s")) & (F.col("block") == F.col("b")))
    permuted = W.partitionBy("source", "block").orderBy(_order(F.lit("partial"), F.col("id")), "id", "tokens")
    before = F.sum("tokens").over(permuted.rowsBetween(W.unboundedPreceding, 0))
    last = last.withColumn("spent", before).where("spent <= left and tokens > 0").withColumn("round", F.floor(F.col("repeats") + 1e-9).cast("int"))
    columns = ["id", "source", "tokens", "weight", "repeats", "block", "round"]
    shown = whole.select(*columns).unionByName(last.select(*columns))
    place = W.partitionBy("source", "block", "round").orderBy(_order(F.col("round"), F.col("id")), "id", "tokens")
    return shown.withColumn("position", F.row_number().over(place).cast("long")).withColumnRenamed("id", id_col)


def op7_temperature_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return schedule(documents(spark, sf_dir, "doc_id", "source", "text")).select("doc_id", "source", "tokens", "round", "block", "position", F.round("weight", 9).alias("weight"), F.round("repeats", 9).alias("repeats"))


def _steps_sql(want: str) -> str:
    """Common tables that narrow the exponent down, a grid a pass; the last gives it as ``low``."""
    good = f"least(1.0, share) >= {ENTROPY_SHARE} - 1e-12" if want == "entropy" else f"most <= {REPEAT_LIMIT} + 1e-12"
    out, before = [], "(SELECT 0.0::DOUBLE AS low)"
    for n in range(1, PASSES + 1):
        step = f"{1 / GRID**n!r}::DOUBLE"
        # from 0 the entropy is reached up to some exponent; the repetition limit is kept from some exponent on
        pick = f"max(e) FILTER ({good})" if want == "entropy" else f"greatest(min(e) FILTER ({good}) - {step if n < PASSES else '0.0'}, 0.0)"
        out.append(
            f"{want}_{n} AS (SELECT coalesce({pick}, {'0.0' if want == 'entropy' else '1.0'}) AS low FROM (SELECT e, CASE WHEN count(*) = 1 THEN 1.0 ELSE "
            f"(ln(sum(pow(p, e))) - e * sum(pow(p, e) * ln(p)) / sum(pow(p, e))) / ln(count(*)) END AS share, max(pow(p, e - 1)) / min(pow(p, e - 1)) AS most "
            f"FROM (SELECT low + i * {step} AS e FROM {before}, range(0, {GRID + 1}) AS g(i)), shares WHERE e <= 1 GROUP BY e))"
        )
        before = f"{want}_{n}"
    return ", ".join(out)


def schedule_sql() -> str:
    """The query's rows in DuckDB's SQL, written apart from the plan above."""
    place = lambda *parts: "md5(concat_ws('|', '" + str(SEED) + "', " + ", ".join(f"coalesce({p}::VARCHAR, 'null')" for p in parts) + "))"
    return f"""
    WITH base AS MATERIALIZED (SELECT doc_id AS id, source, coalesce(len(list_filter(regexp_split_to_array(text, '[\t\n\x0B\f\r ]+'), lambda x: x <> '')), 0)::BIGINT AS tokens FROM documents),
    totals AS MATERIALIZED (SELECT source, sum(tokens)::BIGINT AS total, count(*) AS docs FROM base GROUP BY source),
    shares AS MATERIALIZED (SELECT source, total, docs, total::DOUBLE / sum(total) OVER () AS p FROM totals WHERE total > 0),
    {_steps_sql("entropy")}, {_steps_sql("repeats")},
    chosen AS (SELECT greatest(a.low, b.low) AS e FROM entropy_{PASSES} a, repeats_{PASSES} b),
    raised AS (SELECT source, total, docs, pow(p, e) AS raw FROM shares, chosen),
    plan AS MATERIALIZED (SELECT source, total, docs, raw / sum(raw) OVER () AS weight, greatest(1.0, raw * max(total / raw) OVER () / total) AS repeats FROM raised),
    dealt AS MATERIALIZED (SELECT b.id, b.source, b.tokens, coalesce(p.weight, 0.0) AS weight, coalesce(p.repeats, 1.0) AS repeats, p.total,
        coalesce(('0x' || substr({place("b.id")}, 1, 12))::BIGINT % greatest(1, ceil(p.docs / {BLOCK_DOCS}))::BIGINT, 0) AS block
        FROM base b LEFT JOIN plan p ON b.source IS NOT DISTINCT FROM p.source),
    whole AS (SELECT id, source, tokens, weight, repeats, block, unnest(range(0, floor(repeats + 1e-9)::BIGINT))::INTEGER AS round FROM dealt),
    blocks AS (SELECT source, block, sum(tokens)::BIGINT AS held, floor(greatest(0.0, max(repeats) - floor(max(repeats) + 1e-9)) * max(total))::BIGINT AS budget FROM dealt WHERE total IS NOT NULL GROUP BY source, block),
    remaining AS (SELECT source, block, budget - coalesce(sum(held) OVER (PARTITION BY source ORDER BY {place("'block'", "block")}, block ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS remaining FROM blocks),
    spent AS (SELECT d.*, r.remaining, sum(d.tokens) OVER (PARTITION BY d.source, d.block ORDER BY {place("'partial'", "d.id")}, d.id, d.tokens ROWS UNBOUNDED PRECEDING) AS spent
        FROM dealt d JOIN remaining r ON d.source IS NOT DISTINCT FROM r.source AND d.block = r.block WHERE r.remaining > 0),
    shown AS (SELECT * FROM whole UNION ALL SELECT id, source, tokens, weight, repeats, block, floor(repeats + 1e-9)::INTEGER FROM spent WHERE spent <= remaining AND tokens > 0)
    SELECT id AS doc_id, source, tokens, round, block, row_number() OVER (PARTITION BY source, block, round ORDER BY {place("round", "id")}, id, tokens) AS position,
        round(weight, 9) AS weight, round(repeats, 9) AS repeats FROM shown"""


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", source: str = "source", **options: float) -> DataFrame:
    """The documents themselves, as often as the schedule shows them, with their own columns."""
    shown = schedule(docs, id_col, source, **options).groupBy(F.col(id_col).alias("shown_id"), F.col("source").alias("shown_source")).agg(F.count("*").alias("shown_rows"))
    own = docs.groupBy(F.col(id_col).alias("own_id"), F.col(source).alias("own_source")).agg(F.count("*").alias("own_rows"))
    times = own.join(shown, F.col("own_id").eqNullSafe(F.col("shown_id")) & F.col("own_source").eqNullSafe(F.col("shown_source")), "left")
    # rows that share id and source are shown alike; their showings spread evenly, at least once each
    times = times.select("own_id", "own_source", F.greatest(F.lit(1), F.round(F.col("shown_rows") / F.col("own_rows"))).cast("int").alias("times"))
    out = docs.join(times, F.col(id_col).eqNullSafe(F.col("own_id")) & F.col(source).eqNullSafe(F.col("own_source")), "left")
    return out.withColumn("times", F.explode(F.sequence(F.lit(1), F.coalesce("times", F.lit(1))))).select(*docs.columns)
