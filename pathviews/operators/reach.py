"""Path queries over graphs.

A reach row (src, node, state) says that some path from src to node takes the automaton from its start to state. The
loop plan extends the newest rows by one edge per superstep (join on node and label, distinct, anti-join with what is
known) and writes what is new to the shared folder, several steps a job. The edges of live labels are written once before
either plan begins. Where they are few (their written number is checked), their adjacency is sent to the executors once
instead, and every task walks its own sources; the results are the same.

Where many (node, state) reach each other, what they reach is the same and is found once: ``classes_of`` looks for such classes, a
walk goes from class to class, and all sources of a class share what it finds (``Factored``). What is reached from any seed at
all, without its source, is ``covered``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.lang.automata import Dfa, determinize, is_finite, minimize, useful
from pathviews.plans.rewriting import OTHER, Setting, expand
from pathviews.sources.graphs import Graph, NodeStore
from pathviews.sources.shared import Grown, cut

#: Edges of live labels up to which adjacency is sent to the executors: eight bytes an edge and the names of its nodes,
#: all of which pass through the driver.
LOCAL_EDGES = 800_000
#: Ways through a (node, state), in times out, from which classes are looked for.
HUB_WAYS = 10_000
#: Jobs, at most, in which names spread over classes.
CLASS_JOBS = 8
#: Sources of one class that a part holds on average.
UNIT_SOURCES = 100
#: Supersteps that one job of the loop plan makes.
JOB_STEPS = 3
#: Edges and starts up to which a walk without sources is one task, some hundred bytes of its memory each.
COVERED_ROWS = 3_000_000
#: Sources that one task walks at a time.
SOURCE_BATCH = 500
#: Answers that a task sends at a time.
PAIR_BATCH = 100_000
#: Ends of paths, at most, that are kept as bits of numbers in a walk from the ends; their names pass through the driver.
FEW_ENDS = 4096
#: Rows up to which what a walk from the ends has found is sent to every task.
SENT_ROWS = 200_000
REACH = "src string, node string, state int"


def symbols_of(d: Dfa) -> list[str]:
    return sorted({s for a in d.arcs for s in a})


def transitions(spark: SparkSession, d: Dfa, views: tuple[str, ...] = ()) -> DataFrame:
    """The automaton's arcs as a table; bounded by the state budget, so it may always be broadcast."""
    rows = [(p, s, "view" if s in views else "other" if s == OTHER else "label", q) for p, a in enumerate(d.arcs) for s, q in a.items()]
    return spark.createDataFrame(rows, "state int, sym string, kind string, next int")


def as_symbols(edges: DataFrame, labels: tuple[str, ...], live: list[str]) -> DataFrame:
    """Edges as (src, sym, dst) for the symbols that live arcs read; labels that the automaton doesn't name fold into one."""
    named = [x for x in labels if x != OTHER]
    if OTHER in live:
        sym = F.when(F.col("label").isin(*named), F.col("label")).otherwise(F.lit(OTHER)) if named else F.lit(OTHER)
        folded = edges.select("src", sym.alias("sym"), "dst")
        return folded if set(live) >= {*named, OTHER} else folded.where(F.col("sym").isin(*live))
    return edges.where(F.col("label").isin(*live)).select("src", F.col("label").alias("sym"), "dst")


def reach(moves: DataFrame, d: Dfa, seeds: DataFrame, method: str = "auto") -> DataFrame:
    """All reach rows from ``seeds`` (column node). ``moves``: (src, sym, dst). method: auto, local, loop."""
    d = useful(d)
    moves = cut(moves)
    return factored(moves, d, seeds).rows() if method == "auto" else _reach_plain(moves, d, seeds, method)


def _reach_plain(moves: DataFrame, d: Dfa, seeds: DataFrame, method: str = "auto") -> DataFrame:
    if method == "local" or method == "auto" and moves.count() <= LOCAL_EDGES:
        return _reach_local(seeds.sparkSession, moves.toArrow(), d, seeds)
    return _reach_loop(moves, transitions(seeds.sparkSession, d), seeds)


def _plain_pairs(moves: DataFrame, d: Dfa, seeds: DataFrame, method: str = "auto") -> DataFrame:
    if method == "local" or method == "auto" and moves.count() <= LOCAL_EDGES:
        return _reach_local(seeds.sparkSession, moves.toArrow(), d, seeds, sorted(d.finals))
    if is_finite(d):
        ends = _few_ends(moves, d, seeds)
        return answer_unrolled(moves, d, seeds) if ends is None else _pairs_from_ends(moves, d, seeds, ends)
    return finals_of(_reach_loop(moves, transitions(seeds.sparkSession, d), seeds), d)


def _few_ends(moves: DataFrame, d: Dfa, seeds: DataFrame) -> list[str] | None:
    """The nodes at which paths that read an edge may end, where they are few beside the seeds; else None."""
    last = sorted({s for a in d.arcs for s, q in a.items() if q in d.finals})
    ends = [r.dst for r in moves.where(F.col("sym").isin(*last)).select("dst").distinct().limit(FEW_ENDS + 1).collect()] if last else []
    few = len(ends) <= FEW_ENDS and seeds.select("node").distinct().limit(64 * len(ends)).count() == 64 * len(ends)
    return sorted(ends) if few else None


def _pairs_from_ends(moves: DataFrame, d: Dfa, seeds: DataFrame, ends: list[str]) -> DataFrame:
    """Answers of a finite language, walked from the ends of paths: of each (node, state) that leads to some of them these
    are kept as bits, 64 a row, so rows grow with nodes and not with pairs. No state lies on a cycle, so each is left once."""
    spark = moves.sparkSession
    named = spark.createDataFrame([(x, i // 64, i % 64) for i, x in enumerate(ends)], "dst string, word int, bit int")
    found: dict[int, DataFrame] = {}

    def leads(p: int) -> None:
        for q in set(d.arcs[p].values()) - set(found):
            leads(q)
        own = named.select(F.col("dst").alias("node"), "word", F.expr("shiftleft(1L, bit)").alias("bits")) if p in d.finals and p else None
        for sym, q in sorted(d.arcs[p].items()):
            after = F.broadcast(found[q]) if found[q].count() <= SENT_ROWS else found[q]
            met = moves.where(F.col("sym") == sym).select("src", F.col("dst").alias("node")).join(after, "node").select(F.col("src").alias("node"), "word", "bits")
            own = met if own is None else own.unionByName(met)
        if own is None:
            own = named.where("false").select(F.col("dst").alias("node"), "word", F.lit(0).cast("long").alias("bits"))
        found[p] = cut(own.groupBy("node", "word").agg(F.bit_or("bits").alias("bits")))

    leads(0)
    start = seeds.select("node").distinct()
    held = found[0].join(start, "node", "left_semi").join(F.broadcast(named), "word")
    out = held.where(F.expr("shiftright(bits, bit) & 1") == 1).select(F.col("node").alias("src"), "dst")
    # the empty word; no other word leads back here for sure, so those are dropped that do
    return out.unionByName(start.select(F.col("node").alias("src"), F.col("node").alias("dst"))).distinct() if 0 in d.finals else out


def covered(moves: DataFrame, arcs: DataFrame, starts: DataFrame) -> DataFrame:
    """(node, state) reached from any of ``starts`` (node, state): work in proportion to edges, whatever the sources. One task walks
    up to ``COVERED_ROWS`` edges and starts; more are walked by supersteps."""
    if moves.count() + starts.count() <= COVERED_ROWS:
        return cut(_covered_local(moves, arcs, starts))
    return _covered_loop(moves, arcs, starts)


def _covered_local(moves: DataFrame, arcs: DataFrame, starts: DataFrame) -> DataFrame:
    after: dict[int, list[tuple[str, int]]] = {}
    for r in arcs.select("state", "sym", "next").distinct().collect():
        after.setdefault(r.state, []).append((r.sym, r.next))
    states = 1 + max([0, *after, *(q for a in after.values() for _, q in a)])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(batches, pa.schema([("src", pa.string()), ("sym", pa.string()), ("dst", pa.string()), ("state", pa.int32())]))
        edge = pc.is_null(rows["state"])
        begun = rows.filter(pc.invert(edge))
        names, adjacency = _adjacency(rows.filter(edge), {s for a in after.values() for s, _ in a})
        place = pc.fill_null(pc.index_in(begun["src"], value_set=names), -1).to_numpy()
        state = begun["state"].to_numpy()
        # starts without an edge, or in a state without an arc, are reached by themselves alone
        lone = (place < 0) | (state >= states)
        alone = begun.filter(pa.array(lone)).group_by(["src", "state"]).aggregate([])
        seen = np.zeros(len(names) * states, bool)
        now = np.unique(place[~lone].astype(np.int64) * states + state[~lone])
        while len(now):
            seen[now] = True
            found = [now[:0]]
            for p in np.unique(now % states):
                node = now[now % states == p] // states
                for s, q in after.get(int(p), ()):
                    found.append(_led(adjacency[s], node)[1] * states + q)
            now = np.unique(np.concatenate(found))
            now = now[~seen[now]]
        at = np.flatnonzero(seen)
        out = pa.table({"node": names.take(pa.array(at // states)), "state": pa.array((at % states).astype(np.int32))})
        yield from pa.table({"node": alone["src"], "state": alone["state"]}).to_batches(PAIR_BATCH)
        yield from out.to_batches(PAIR_BATCH)

    begun = starts.select(F.col("node").alias("src"), F.lit(None).cast("string").alias("sym"), F.lit(None).cast("string").alias("dst"), F.col("state").cast("int"))
    rows = moves.select("src", "sym", "dst", F.lit(None).cast("int").alias("state")).unionByName(begun)
    return rows.repartition(1).mapInArrow(work, "node string, state int")


def _covered_loop(moves: DataFrame, arcs: DataFrame, starts: DataFrame) -> DataFrame:
    key = ["node", "state"]
    arcs = arcs.select("state", "sym", "next")
    known = Grown(starts.select(*key).distinct().withColumn("level", F.lit(JOB_STEPS - 1)))
    frontier = known.rows().select(*key)
    while not frontier.isEmpty():
        found, level = None, frontier
        for i in range(JOB_STEPS):
            wanted = level.join(F.broadcast(arcs), "state").select(F.col("node").alias("at"), "sym", "next").distinct()
            level = wanted.join(moves.select(F.col("src").alias("at"), "sym", "dst"), ["at", "sym"]).select(F.col("dst").alias("node"), F.col("next").alias("state")).distinct()
            own = level.withColumn("level", F.lit(i))
            found = own if found is None else found.unionByName(own)
        found = found.groupBy(*key).agg(F.min("level").alias("level")).join(known.rows().select(*key), key, "left_anti")
        frontier = known.add(found).where(F.col("level") == JOB_STEPS - 1).select(*key)
    return known.rows().select(*key)


def cyclic_states(d: Dfa) -> list[int]:
    """States that lie on a cycle of the automaton."""
    after = [set(a.values()) for a in d.arcs]
    out = []
    for p in range(len(d.arcs)):
        seen, todo = set(), list(after[p])
        while todo:
            q = todo.pop()
            if q not in seen:
                seen.add(q)
                todo += after[q]
        if p in seen:
            out.append(p)
    return out


def _place(state: Column | str, node: Column | str) -> Column:
    """A (node, state) as one string."""
    return F.concat_ws("|", F.col(state) if isinstance(state, str) else state, F.col(node) if isinstance(node, str) else node)


def _product(moves: DataFrame, arcs: DataFrame) -> DataFrame:
    """Edges (a, b) between (node, state), written as one string each."""
    return moves.join(F.broadcast(arcs.select("state", "sym", "next")), "sym").select(_place("state", "src").alias("a"), _place("next", "dst").alias("b"))


def classes_of(moves: DataFrame, d: Dfa) -> DataFrame | None:
    """(v, unit): classes of (node, state) ``v`` that reach each other, named by one of them; None where no (node, state) has many
    ways through it.

    Each takes the name of the one with most ways through it of those that lead to it, over at most ``CLASS_JOBS`` jobs; those
    that lead back among equal names are its class. A class may be found in part, and what is in none stands for itself.
    """
    spark, states = moves.sparkSession, cyclic_states(d)
    if not states:
        return None
    between = transitions(spark, d).where(F.col("state").isin(*states) & F.col("next").isin(*states)).select("state", "sym", "next")
    degree = lambda node, sym: moves.groupBy(F.col(node).alias("node"), "sym").agg(F.count("*").alias("n"))
    out = degree("src", "sym").join(F.broadcast(between), "sym").groupBy("node", "state").agg(F.sum("n").alias("out"))
    into = degree("dst", "sym").join(F.broadcast(between), "sym").groupBy("node", F.col("next").alias("state")).agg(F.sum("n").alias("into"))
    named = cut(out.join(into, ["node", "state"]).select(_place("state", "node").alias("v"), (F.col("out") * F.col("into")).alias("ways")))
    if (named.agg(F.max("ways")).first()[0] or 0) < HUB_WAYS:
        return None
    key = named.select(F.col("v").alias("a"))
    steps = _product(moves, between).where("a <> b").distinct().join(key, "a", "left_semi").join(key.withColumnRenamed("a", "b"), "b", "left_semi")
    steps = cut(steps.select("a", "b"))
    best = named.select("v", F.struct("ways", F.col("v").alias("unit")).alias("name"))
    for _ in range(CLASS_JOBS):
        found = best.select("v", "name", F.col("name").alias("before"))
        for _ in range(JOB_STEPS):
            met = found.select(F.col("v").alias("a"), "name").join(steps, "a").select(F.col("b").alias("v"), "name", F.lit(None).alias("before"))
            found = found.unionByName(met).groupBy("v").agg(F.max("name").alias("name"), F.max("before").alias("before"))
        best = cut(found)
        if best.where("name <> before").isEmpty():
            break
        best = best.select("v", "name")
    names = best.select("v", F.col("name.unit").alias("unit"))
    same = steps.join(names.select(F.col("v").alias("a"), F.col("unit").alias("ua")), "a").join(names.select(F.col("v").alias("b"), F.col("unit").alias("ub")), "b").where("ua = ub")
    lead = cut(same.select(F.col("b").alias("src"), F.lit("x").alias("sym"), F.col("a").alias("dst")))
    one = spark.createDataFrame([(0, "x", 0)], "state int, sym string, next int")
    back = covered(lead, one, names.where("v = unit").select(F.col("v").alias("node"), F.lit(0).alias("state")))
    return cut(names.join(back.select(F.col("node").alias("v")), "v", "left_semi"))


@dataclass
class Factored:
    """Reach rows by a walk from each of ``rest`` (node), or where classes are found all of ``sources`` (src, unit), ``found``
    (unit, to), the units that those units reach, and ``members`` (to, node, state) of these, each (node, state) in one of them."""

    moves: DataFrame
    d: Dfa
    rest: DataFrame
    method: str = "auto"
    sources: DataFrame | None = None
    found: DataFrame | None = None
    members: DataFrame | None = None

    def rows(self) -> DataFrame:
        if self.sources is None:
            return _reach_plain(self.moves, self.d, self.rest, self.method)
        return _dealt(self.sources, self.found.join(self.members, "to").select("unit", "node", "state")).select("src", "node", "state")

    def counts(self) -> DataFrame:
        """(state, reach_rows)."""
        if self.sources is None:
            return _reach_plain(self.moves, self.d, self.rest, self.method).groupBy("state").agg(F.count("*").alias("reach_rows"))
        held = self.members.groupBy("to", "state").agg(F.count("*").alias("m"))
        each = self.found.join(self.sources.groupBy("unit").agg(F.count("*").alias("k")), "unit").groupBy("to").agg(F.sum("k").alias("k"))
        return each.join(held, "to").groupBy("state").agg(F.sum(F.col("m") * F.col("k")).alias("reach_rows"))

    def pairs(self) -> DataFrame:
        """Answers (src, dst)."""
        if self.sources is None:
            return _plain_pairs(self.moves, self.d, self.rest, self.method)
        ends = sorted(self.d.finals)
        held = self.members.where(F.col("state").isin(*ends) if ends else F.lit(False)).select("to", F.col("node").alias("dst"))
        led = self.found.join(held, "to").select("unit", "dst")
        return _dealt(self.sources, led if len(ends) == 1 else led.distinct()).select("src", "dst")


def _dealt(sources: DataFrame, led: DataFrame) -> DataFrame:
    """Every one of ``sources`` (src, unit) with every row of ``led`` of its unit. Sources of one unit are dealt over parts of
    ``UNIT_SOURCES`` on average, each of which gets that unit's rows, so no task makes all rows of a large class."""
    led, tasks = cut(led), sources.sparkSession.sparkContext.defaultParallelism
    parts = sources.groupBy("unit").agg(F.count("*").alias("n")).where(F.col("n") > UNIT_SOURCES).select("unit", F.ceil(F.col("n") / UNIT_SOURCES).cast("int").alias("parts"))
    parts = F.broadcast(cut(parts))
    several = F.coalesce("parts", F.lit(1))
    own = sources.join(parts, "unit", "left").select("unit", F.pmod(F.xxhash64("src"), several).cast("int").alias("part"), "src").repartition(8 * tasks, "unit", "part")
    rows = led.join(parts, "unit", "left").withColumn("part", F.explode(F.sequence(F.lit(0), several - 1))).drop("parts").repartition(8 * tasks, "unit", "part")
    return own.join(rows.hint("shuffle_hash"), ["unit", "part"]).drop("unit", "part")


def factored(moves: DataFrame, d: Dfa, seeds: DataFrame, method: str = "auto") -> Factored:
    """Reach rows of ``seeds`` over written ``moves``, with what classes reach found once for each; ``d`` is useful."""
    classes = classes_of(moves, d)
    if classes is None:
        return Factored(moves, d, seeds.select("node").distinct(), method)
    spark = moves.sparkSession
    unit = lambda df, v, name: df.join(classes.select(F.col("v").alias(v), F.col("unit").alias(name)), v, "left").withColumn(name, F.coalesce(name, v))
    between = unit(unit(_product(moves, transitions(spark, d)), "a", "ua"), "b", "ub").where("ua <> ub")
    between = cut(between.select(F.col("ua").alias("src"), F.lit("x").alias("sym"), F.col("ub").alias("dst")).distinct())
    sources = cut(unit(seeds.select(F.col("node").alias("src")).distinct().withColumn("v", _place(F.lit(0), "src")), "v", "unit").select("src", "unit"))
    found = _reach_plain(between, Dfa([{"x": 0}], {0}), sources.select(F.col("unit").alias("node")).distinct(), method)
    found = cut(found.select(F.col("src").alias("unit"), F.col("node").alias("to")))
    alone = found.select(F.col("to").alias("v")).distinct().join(classes, "v", "left_anti").select("v", F.col("v").alias("to"))
    held = classes.select("v", F.col("unit").alias("to")).unionByName(alone)
    members = held.select("to", F.regexp_replace("v", r"(?s)^\d+\|", "").alias("node"), F.substring_index("v", "|", 1).cast("int").alias("state"))
    return Factored(moves, d, sources.select(F.col("src").alias("node")), method, sources, found, cut(members))


def _adjacency(table: pa.Table, symbols: set[str]) -> tuple[pa.Array, dict[str, tuple[np.ndarray, np.ndarray]]]:
    """Node names, and for each symbol the targets of each node by their places in these."""
    both = pa.chunked_array([*table["src"].chunks, *table["dst"].chunks], pa.string()).dictionary_encode().unify_dictionaries()
    names = both.chunk(0).dictionary if both.num_chunks else pa.array([], pa.string())
    coded = np.concatenate([np.zeros(0, np.int64), *(c.indices.to_numpy() for c in both.chunks)]).astype(np.int64)
    src, dst = coded[: table.num_rows], coded[table.num_rows :]
    sym = table["sym"].to_numpy()
    adjacency = {}
    for s in symbols:
        own = np.flatnonzero(sym == s)
        order = own[np.argsort(src[own], kind="stable")]
        heads = np.searchsorted(src[order], np.arange(len(names) + 1))
        adjacency[s] = (heads, dst[order].astype(np.int64))
    return names, adjacency


def _led(adjacency: tuple[np.ndarray, np.ndarray], node: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """How many targets each of ``node`` has, and these."""
    heads, tails = adjacency
    low = heads[node]
    size = heads[node + 1] - low
    total = int(size.sum())
    return size, tails[np.repeat(low - np.concatenate(([0], np.cumsum(size)[:-1])), size) + np.arange(total)] if total else tails[:0]


def _reach_local(spark: SparkSession, table: pa.Table, d: Dfa, seeds: DataFrame, ends: list[int] | None = None) -> DataFrame:
    """Reach rows, or with ``ends`` only the distinct pairs (src, dst) whose state is one of them."""
    names, adjacency = _adjacency(table, {x for a in d.arcs for x in a})
    shared = spark.sparkContext.broadcast((names, adjacency, d.arcs))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, adjacency, arcs = shared.value
        states = len(arcs)
        for batch in batches:
            every = batch.column(0)
            places = pc.fill_null(pc.index_in(every, value_set=names), -1).to_numpy(zero_copy_only=False)
            for i in range(0, len(every), SOURCE_BATCH):
                sources, place = every.slice(i, SOURCE_BATCH), places[i : i + SOURCE_BATCH]
                known = place >= 0
                if ends is None:
                    yield pa.RecordBatch.from_arrays([sources, sources, pa.array(np.zeros(len(sources), np.int32))], names=["src", "node", "state"])
                elif 0 in ends and not known.all():
                    lone = sources.filter(pa.array(~known))
                    yield pa.RecordBatch.from_arrays([lone, lone], names=["src", "dst"])
                who, node = np.flatnonzero(known), place[known].astype(np.int64)
                state = np.zeros(len(who), np.int64)
                seen = np.sort((who * len(names) + node) * states + state)
                while len(who):
                    found = []
                    for p in np.unique(state):
                        at = state == p
                        for s, q in arcs[p].items():
                            size, tails = _led(adjacency[s], node[at])
                            if len(tails):
                                found.append((np.repeat(who[at], size) * len(names) + tails) * states + q)
                    if not found:
                        break
                    new = np.setdiff1d(np.unique(np.concatenate(found)), seen, assume_unique=True)
                    seen = np.union1d(seen, new)
                    who, node, state = new // states // len(names), new // states % len(names), new % states
                    if len(new) and ends is None:
                        yield pa.RecordBatch.from_arrays([sources.take(pa.array(who)), names.take(pa.array(node)), pa.array(state.astype(np.int32))], names=["src", "node", "state"])
                if ends is not None:
                    final = np.unique(seen[np.isin(seen % states, ends)] // states)
                    for n in range(0, len(final), PAIR_BATCH):
                        part = final[n : n + PAIR_BATCH]
                        yield pa.RecordBatch.from_arrays([sources.take(pa.array(part // len(names))), names.take(pa.array(part % len(names)))], names=["src", "dst"])

    # sources are few bytes but may have many rows, so they are dealt over tasks by number
    return seeds.select("node").distinct().repartition(2 * spark.sparkContext.defaultParallelism, "node").mapInArrow(work, REACH if ends is None else "src string, dst string")


def _start(seeds: DataFrame) -> DataFrame:
    return seeds.select(F.col("node").alias("src"), "node").distinct().withColumn("state", F.lit(0))


def step(frontier: DataFrame, arcs: DataFrame, moves: DataFrame) -> DataFrame:
    """One superstep: the frontier's arcs (broadcast) joined with edges on node and symbol."""
    wanted = frontier.join(F.broadcast(arcs.select("state", "sym", "next")), "state").select("src", F.col("node").alias("at"), "sym", "next")
    met = wanted.join(moves.select(F.col("src").alias("at"), "sym", "dst"), ["at", "sym"])
    return met.select("src", F.col("dst").alias("node"), F.col("next").alias("state")).distinct()


def _reach_loop(moves: DataFrame, arcs: DataFrame, seeds: DataFrame) -> DataFrame:
    """``moves`` is a written table. A job makes ``JOB_STEPS`` supersteps; what its last one finds new is the next frontier."""
    key = ["src", "node", "state"]
    known = Grown(_start(seeds).withColumn("level", F.lit(JOB_STEPS - 1)))
    frontier = known.rows().select(*key)
    while not frontier.isEmpty():
        found, level = None, frontier
        for i in range(JOB_STEPS):
            level = step(level, arcs, moves)
            own = level.withColumn("level", F.lit(i))
            found = own if found is None else found.unionByName(own)
        found = found.groupBy(*key).agg(F.min("level").alias("level")).join(known.rows(), key, "left_anti")
        frontier = known.add(found).where(F.col("level") == JOB_STEPS - 1).select(*key)
    return known.rows().select(*key)


def superstep_sizes(moves: DataFrame, d: Dfa, seeds: DataFrame) -> DataFrame:
    """What the loop plan finds new in each superstep: step, reach_rows, sources; step 0 are the seeds."""
    d, key = useful(d), ["src", "node", "state"]
    moves, arcs = cut(moves), transitions(seeds.sparkSession, d)
    known = Grown(_start(seeds).withColumn("step", F.lit(0)))
    frontier, n = known.rows(), 0
    while not frontier.isEmpty():
        n += 1
        frontier = known.add(step(frontier, arcs, moves).join(known.rows(), key, "left_anti").withColumn("step", F.lit(n)))
    return known.rows().groupBy("step").agg(F.count("*").alias("reach_rows"), F.count_distinct("src").alias("sources"))


def finals_of(rows: DataFrame, d: Dfa) -> DataFrame:
    """Answers: pairs whose state is final."""
    ends = sorted(useful(d).finals)
    return rows.where(F.col("state").isin(*ends) if ends else F.lit(False)).select("src", F.col("node").alias("dst")).distinct()


def answer(graph: Graph, d: Dfa, labels: tuple[str, ...], seeds: DataFrame | None = None, method: str = "auto") -> DataFrame:
    """Direct answer of a path query: pairs (src, dst). The empty word gives every seed with itself."""
    d = useful(d)
    moves = as_symbols(graph.walked, labels, symbols_of(d)) if symbols_of(d) else graph.edges.select("src", F.col("label").alias("sym"), "dst").where("false")
    moves, start = cut(moves), graph.nodes if seeds is None else seeds
    return factored(moves, d, start).pairs() if method == "auto" else _plain_pairs(moves, d, start, method)


def materialize(graph: Graph, s: Setting, path: str | None = None, method: str = "auto") -> DataFrame:
    """The view graph: answers of all views as edges labelled by their names; written by view if a path is given."""
    out = None
    for name, d in s.views.items():
        own = answer(graph, d, s.labels, method=method).select("src", F.lit(name).alias("label"), "dst")
        out = own if out is None else out.unionByName(own)
    if path:
        out.write.mode("overwrite").partitionBy("label").parquet(path)
        out = out.sparkSession.read.parquet(path).select("src", "label", "dst")
    return out


def check_views(view_edges: DataFrame, graph: Graph, s: Setting) -> DataFrame:
    """view, missing, surplus: how far stored views are from the database."""
    fresh = materialize(graph, s)
    rows = fresh.exceptAll(view_edges).withColumn("kind", F.lit(1)).unionByName(view_edges.exceptAll(fresh).withColumn("kind", F.lit(2)))
    return rows.groupBy("label").agg(F.count_if(F.col("kind") == 1).alias("missing"), F.count_if(F.col("kind") == 2).alias("surplus")).withColumnRenamed("label", "view")


def asked_nodes(rewriting: Dfa, views: DataFrame, db: Graph, s: Setting, seeds: DataFrame | None = None) -> DataFrame:
    """Nodes (node), written, that a walk over the view graph and the database reaches in a state that asks for a label."""
    d = useful(rewriting)
    asks = [p for p, a in enumerate(d.arcs) if any(x not in s.views for x in a)]
    live = symbols_of(d)
    start = _start(db.nodes if seeds is None else seeds)
    if not asks:
        return start.select("node").where("false")
    moves = as_symbols(db.walked, s.labels, [x for x in live if x not in s.views]).unionByName(views.where(F.col("label").isin(*[x for x in live if x in s.views])).select("src", F.col("label").alias("sym"), "dst"))
    return cut(covered(moves, transitions(db.edges.sparkSession, d), start).where(F.col("state").isin(*asks)).select("node").distinct())


def answer_lazy(rewriting: Dfa, views: DataFrame, db: Graph, s: Setting, seeds: DataFrame | None = None, prefetch: bool = True, fetch: str = "all", method: str = "auto", parts: str = "both", asked: DataFrame | None = None) -> tuple[DataFrame | None, DataFrame | None]:
    """(answers, log): view arcs are walked on the stored view graph, the database is read node by node where a label arc
    leaves a reached state.

    ``views`` is a written table, which is read where it is.

    log: one row (fetched, edges, view_lookups, label_lookups), counting distinct nodes fetched, their edges pulled, and
    reach rows that asked the views or the fetched edges. ``prefetch`` first fetches every node with an out-edge of a
    label that leaves the start state, as the algorithm does for evaluation from all nodes. ``fetch``: all out-edges of
    a node, or only the labels needed. ``parts``: both, or only the ``answers``, or only the log's column ``fetched``. ``asked``:
    the ``asked_nodes``, where they are known from before; the plan "loop" finds them on its way.

    What is fetched depends on the (node, state) reached, not on their sources, so nodes are fetched along a walk without
    sources; what that has brought is then walked from each source.
    """
    spark = db.edges.sparkSession
    d = useful(rewriting)
    names = tuple(s.views)
    start = seeds if seeds is not None else db.nodes
    live = symbols_of(d)
    label_live = [x for x in live if x not in names]
    asks_label = sorted({p for p, a in enumerate(d.arcs) if any(x not in names for x in a)})
    asks_view = sorted({p for p, a in enumerate(d.arcs) if any(x in names for x in a)})
    first = [x for x in d.arcs[0] if x not in names]
    in_views = views.where(F.col("label").isin(*[x for x in live if x in names])).select("src", F.col("label").alias("sym"), "dst") if any(x in names for x in live) else None
    none = db.edges.select("src", F.col("label").alias("sym"), "dst").where("false")
    in_db = as_symbols(db.walked, s.labels, label_live) if label_live else none
    in_views = none if in_views is None else in_views
    opened = as_symbols(db.walked, s.labels, first).select(F.col("src").alias("node")).distinct() if prefetch and first else db.nodes.where("false")
    arcs, reads = transitions(spark, d), F.col("state").isin(*asks_label)
    if method != "loop":
        fetched = opened
        if parts != "answers":
            asked = asked_nodes(d, views, db, s, start) if asked is None else asked
            fetched = asked.unionByName(opened).distinct()
        if parts == "fetched":
            return None, fetched.agg(F.count("*").alias("fetched"))
        moves = in_views.unionByName(cut(in_db))
    else:
        # the local graph grows by what is fetched; a node is fetched once, before the step that reads its labels
        # labels that no live arc reads don't come along; views are written and stay where they are
        named = [x for x in s.labels if x != OTHER]
        gone = [x for x in named if x not in label_live]
        kept = db.walked.where(F.col("label").isin(*label_live)) if OTHER not in label_live else db.walked.where(~F.col("label").isin(*gone)) if gone else db.walked
        store = NodeStore(cut(kept))
        wanted = None if fetch == "all" or OTHER in label_live else label_live
        pull = lambda nodes: as_symbols(store.fetch(nodes, wanted), s.labels, label_live) if label_live else none
        asked_for = Grown(opened)
        local = Grown(pull(asked_for.rows()), base=in_views)
        walked = Grown(_start(start).select("node", "state"))
        frontier = walked.rows()
        while not frontier.isEmpty():
            if asks_label:
                need = frontier.where(reads).select("node").distinct()
                need = asked_for.add(need.join(asked_for.rows(), "node", "left_anti"))
                if not need.isEmpty():
                    local.add(pull(need))
            next_ = step(frontier.withColumn("src", F.lit("")), arcs, local.rows()).select("node", "state")
            frontier = walked.add(next_.join(walked.rows(), ["node", "state"], "left_anti"))
        fetched, moves = asked_for.rows(), local.rows()
    if parts == "fetched":
        return None, fetched.agg(F.count("*").alias("fetched"))
    found = factored(moves, d, start, method)
    if parts == "answers":
        return found.pairs(), None
    pulled = db.edges if fetch == "all" else as_symbols(db.edges, s.labels, label_live).withColumnRenamed("sym", "label") if label_live else none.withColumnRenamed("sym", "label")
    edges = pulled.join(fetched.select(F.col("node").alias("src")), "src", "left_semi").agg(F.count("*").alias("edges"))
    total = lambda states: F.coalesce(F.sum(F.when(F.col("state").isin(*states), F.col("reach_rows"))), F.lit(0)).cast("long") if states else F.lit(0).cast("long")
    asked = found.counts().agg(F.count("*").alias("states"), total(asks_view).alias("view_lookups"), total(asks_label).alias("label_lookups")).drop("states")
    log = fetched.agg(F.count("*").alias("fetched")).crossJoin(edges).crossJoin(asked)  # one row each
    return found.pairs(), log


def stored_steps(graph: Graph, s: Setting) -> DataFrame:
    """The view graph, written as the steps that views are made of: the edges that a view reads, labelled by its name and theirs.
    The pairs of a view may be the square of a group of nodes; its steps never outnumber the edges."""
    out = None
    for name, d in s.views.items():
        own = as_symbols(graph.walked, s.labels, symbols_of(useful(d))).select("src", F.concat(F.lit(f"{name}/"), "sym").alias("label"), "dst")
        out = own if out is None else out.unionByName(own)
    return cut(out)


def over_steps(rewriting: Dfa, s: Setting) -> tuple[Dfa, Setting]:
    """The rewriting with the name of each view replaced by its words of steps, and a setting that has these steps for views.

    Over ``stored_steps`` answers and fetched nodes are those over pairs: a state asks for a label after the same words.
    Lookups are not, as rows within a view count."""
    views = {n: Dfa([{f"{n}/{x}": q for x, q in a.items()} for a in v.arcs], v.finals) for n, v in ((n, useful(v)) for n, v in s.views.items())}
    steps = sorted({x for v in views.values() for x in symbols_of(v)})
    d = minimize(determinize(expand(rewriting, Setting(s.query, views, (*s.labels, *steps), s.budget)), (*s.labels, *steps), s.budget))
    return d, Setting(s.query, {x: Dfa([{x: 1}, {}], {1}) for x in steps}, s.labels, s.budget)


def through_views(d: Dfa, s: Setting) -> set[tuple[int, str, int]]:
    """Arcs (state, sym, next) over labels alone: an arc that reads a view becomes ways through a copy of the view's automaton,
    one copy for each view and state it leads to. States of ``d`` keep their numbers; no view has the empty word."""
    arcs: set[tuple[int, str, int]] = set()
    copies: dict[tuple[str, int], int] = {}
    number = len(d.arcs)
    for p, a in enumerate(d.arcs):
        for x, q in a.items():
            if x not in s.views:
                arcs.add((p, x, q))
                continue
            v = useful(s.views[x])
            new = (x, q) not in copies
            if new:
                copies[x, q], number = number, number + len(v.arcs)
            base = copies[x, q]
            ways = [(p, 0), *((base + u, u) for u in range(len(v.arcs)) if new)]
            for at, u in ways:
                for sym, t in v.arcs[u].items():
                    if v.arcs[t]:
                        arcs.add((at, sym, base + t))
                    if t in v.finals:
                        arcs.add((at, sym, q))
    return arcs


def fetched_through(rewriting: Dfa, db: Graph, s: Setting, seeds: DataFrame | None = None, prefetch: bool = True) -> DataFrame:
    """One row (fetched), as the log of ``answer_lazy`` over exact views has it, without their pairs: what is fetched depends
    on the (node, state) reached, and a view leads to the same nodes by its own labels. Every node with an edge out that a
    view reads is taken to be a node of the graph."""
    spark, d = db.edges.sparkSession, useful(rewriting)
    arcs = through_views(d, s)
    asks = {p for p, a in enumerate(d.arcs) if any(x not in s.views for x in a)}
    # only states that lead to a fetch are walked into
    before, size = set(asks), -1
    while size < len(before):
        size = len(before)
        before |= {p for p, _, q in arcs if q in before}
    arcs = sorted(a for a in arcs if a[2] in before)
    first = [x for x in d.arcs[0] if x not in s.views] if prefetch else []
    live = sorted({x for _, x, _ in arcs} | set(first))
    start = db.nodes if seeds is None else seeds
    if not asks:
        return start.where("false").agg(F.count("*").alias("fetched"))
    moves = cut(as_symbols(db.walked, s.labels, live)) if live else db.edges.select("src", F.col("label").alias("sym"), "dst").where("false")
    opened = moves.where(F.col("sym").isin(*first)) if first else moves.where("false")
    reached = covered(moves, spark.createDataFrame(arcs, "state int, sym string, next int"), _start(start))
    nodes = reached.where(F.col("state").isin(*asks)).select("node").unionByName(opened.select(F.col("src").alias("node")))
    return nodes.agg(F.count_distinct("node").alias("fetched"))


def direct_fetches(db: Graph, d: Dfa, labels: tuple[str, ...], seeds: DataFrame | None = None) -> DataFrame:
    """Nodes whose edges the direct evaluation reads: reached in a state that has an arc. One row (fetched)."""
    d = useful(d)
    live = [p for p, a in enumerate(d.arcs) if a]
    found = covered(cut(as_symbols(db.walked, labels, symbols_of(d))), transitions(db.edges.sparkSession, d), _start(db.nodes if seeds is None else seeds))
    return found.where(F.col("state").isin(*live)).agg(F.count_distinct("node").alias("fetched"))


def answer_unrolled(moves: DataFrame, d: Dfa, seeds: DataFrame) -> DataFrame:
    """A finite language as one plan: one join for each step of its longest word, words with a common beginning shared."""
    d = useful(d)
    if not is_finite(d):
        raise ValueError("only finite languages unroll")
    layers: dict[int, DataFrame] = {0: seeds.select(F.col("node").alias("src"), "node").distinct()}
    out, several = layers[0].select("src", F.col("node").alias("dst")) if 0 in d.finals else None, False
    while layers:
        after: dict[int, DataFrame] = {}
        for p, rows in layers.items():
            for sym, q in sorted(d.arcs[p].items()):
                own = moves.where(F.col("sym") == sym).select(F.col("src").alias("node"), F.col("dst").alias("to"))
                met = rows.join(own, "node").select("src", F.col("to").alias("node"))
                after[q] = after[q].unionByName(met) if q in after else met
        layers = {q: rows.distinct() for q, rows in after.items()}
        for q, rows in layers.items():
            if q in d.finals:
                own = rows.select("src", F.col("node").alias("dst"))
                out, several = (own, False) if out is None else (out.unionByName(own), True)
    if out is not None:
        return out.distinct() if several else out  # a layer's pairs are distinct
    return seeds.select(F.col("node").alias("src"), F.col("node").alias("dst")).where("false")


def to_recursive_sql(d: Dfa, moves: str, seeds: str, dialect: str = "duckdb") -> str:
    """SQL for the answers over relations ``moves`` (src, sym, dst) and ``seeds`` (node).

    duckdb: UNION drops rows already known, so cycles end. spark: its recursion only unites all, so the graph must be
    acyclic and shallow.
    """
    d = useful(d)
    arcs = ", ".join(f"({p}, '{s}', {q})" for p, a in enumerate(d.arcs) for s, q in sorted(a.items())) or "(-1, '', -1)"
    ends = ", ".join(map(str, sorted(d.finals))) or "-1"
    union = "UNION" if dialect == "duckdb" else "UNION ALL"
    return (
        f"WITH RECURSIVE arcs(state, sym, nxt) AS (SELECT * FROM (VALUES {arcs}) AS v(state, sym, nxt)), "
        f"reach(src, node, state) AS (SELECT node, node, 0 FROM {seeds} {union} "
        f"SELECT r.src, m.dst, a.nxt FROM reach r JOIN arcs a ON a.state = r.state JOIN {moves} m ON m.src = r.node AND m.sym = a.sym) "
        f"SELECT DISTINCT src, node AS dst FROM reach WHERE state IN ({ends})"
    )


def answer_with_path(graph: Graph, d: Dfa, labels: tuple[str, ...], seeds: DataFrame) -> DataFrame:
    """Answers with a shortest label word for each (ties: the alphabetically least), as src, dst, word; of any length."""
    spark = seeds.sparkSession
    d = useful(d)
    arcs = transitions(spark, d)
    moves = cut(as_symbols(graph.edges, labels, symbols_of(d)))
    known = Grown(_start(seeds).withColumn("word", F.array().cast("array<string>")))
    frontier = known.rows()
    while not frontier.isEmpty():
        wanted = frontier.join(F.broadcast(arcs.select("state", "sym", "next")), "state").select("src", F.col("node").alias("at"), "sym", "next", "word")
        met = wanted.join(moves.select(F.col("src").alias("at"), "sym", "dst"), ["at", "sym"])
        found = met.groupBy("src", F.col("dst").alias("node"), F.col("next").alias("state")).agg(F.min(F.concat("word", F.array("sym"))).alias("word"))
        frontier = known.add(found.join(known.rows(), ["src", "node", "state"], "left_anti"))
    ends = sorted(d.finals)
    best = known.rows().where(F.col("state").isin(*ends) if ends else F.lit(False)).groupBy("src", F.col("node").alias("dst")).agg(F.min(F.struct(F.size("word").alias("n"), "word")).alias("b"))
    return best.select("src", "dst", F.array_join("b.word", ".").alias("word"))


def estimate_answers(moves: DataFrame, d: Dfa, nodes: DataFrame, fraction: float = 0.1, seed: int = 1) -> DataFrame:
    """Approximate number of answers from a sample of seeds; one row (estimate)."""
    some = nodes.sample(fraction=fraction, seed=seed)
    return finals_of(reach(moves, d, some), d).agg((F.count("*") / F.lit(fraction)).cast("long").alias("estimate"))
