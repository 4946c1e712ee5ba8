"""Conjunctive path queries: rules over path atoms, answered by joins or through a cache that knows what it is complete for.

The cache holds pairs by symbol and a ledger of sources it is locally complete for (null: globally). Sources with an
empty answer are in the ledger too, so they are not evaluated again.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.lang.automata import Dfa, determinize, is_finite, minimize, useful
from pathviews.lang.regex import Regex, RegexError, parse_regex
from pathviews.operators.reach import LOCAL_EDGES, answer, as_symbols, covered, finals_of, reach, step, symbols_of, through_views, transitions, _start
from pathviews.plans.rewriting import Setting, expand, fold_alphabet, language, saturated, setting
from pathviews.sources.graphs import Graph
from pathviews.sources.shared import Grown, _written, collected, cut, dropped


@dataclass(frozen=True)
class Atom:
    y: str
    regex: Regex
    z: str


@dataclass(frozen=True)
class Crpq:
    head: tuple[str, ...]
    atoms: tuple[Atom, ...]

    def variables(self) -> list[str]:
        return list(dict.fromkeys(v for a in self.atoms for v in (a.y, a.z)))


def parse_crpq(text: str) -> Crpq:
    """``Q(x, z) :- x <r.s> y, y <t*> z``; every head variable must occur in the body."""
    m = re.fullmatch(r"\s*\w+\s*\(([^)]*)\)\s*:-\s*(.*)", text, re.S)
    if not m:
        raise RegexError(f"no rule: {text!r}")
    head = tuple(v.strip() for v in m[1].split(",") if v.strip())
    parts = re.findall(r"\s*(\w+)\s*<([^>]*)>\s*(\w+)\s*(?:,|$)", m[2])
    if not parts or re.sub(r"\s*(\w+)\s*<([^>]*)>\s*(\w+)\s*(?:,|$)", "", m[2]).strip():
        raise RegexError(f"can't read the body of {text!r}")
    q = Crpq(head, tuple(Atom(y, parse_regex(e), z) for y, e, z in parts))
    if missing := set(head) - set(q.variables()):
        raise RegexError(f"head variables {sorted(missing)} are not in the body")
    return q


@dataclass
class Stats:
    """Edges of each label; atoms that start with rare labels come first."""

    edges: dict[str, int] = field(default_factory=dict)

    def weight(self, r: Regex) -> float:
        return min((self.edges.get(s, 1) for s in r.symbols()), default=1)


def plan_atoms(q: Crpq, bound: set[str] = frozenset(), stats: Stats | None = None) -> list[tuple[Atom, str]]:
    """Greedy order with modes: an atom whose y is bound goes first, the cheaper of several; mode tells what is bound."""
    stats = stats or Stats()
    known, rest, out = set(bound), list(q.atoms), []
    while rest:
        a = min(rest, key=lambda a: (a.y not in known, a.z not in known, stats.weight(a.regex), rest.index(a)))
        rest.remove(a)
        out.append((a, f"{'bound' if a.y in known else 'free'}/{'bound' if a.z in known else 'free'}"))
        known |= {a.y, a.z}
    return out


def join_bindings(left: DataFrame | None, right: DataFrame) -> DataFrame:
    """Natural join on shared variables. Without any, the two are independent parts of the query and every pair answers it:
    the smaller part is sent to the other's tasks, and must have no more than ``PRODUCT_ROWS`` rows."""
    if left is None:
        return right
    on = [c for c in left.columns if c in right.columns]
    if on:
        return left.join(right, on)
    for one, other in ((left, right), (right, left)):
        if one.limit(PRODUCT_ROWS + 1).count() <= PRODUCT_ROWS:
            return other.crossJoin(F.broadcast(one)).select(*left.columns, *right.columns)
    raise ValueError(f"two independent parts of the query have over {PRODUCT_ROWS} rows each; ask them apart")


#: Rows of the smaller of two independent parts of a query.
PRODUCT_ROWS = 100_000


def _pairs(pairs: DataFrame, a: Atom) -> DataFrame:
    if a.y == a.z:
        return pairs.where("src = dst").select(F.col("src").alias(a.y))
    return pairs.select(F.col("src").alias(a.y), F.col("dst").alias(a.z))


def _headed(bindings: DataFrame, q: Crpq) -> DataFrame:
    if not q.head:
        return bindings.limit(1).agg((F.count("*") > 0).alias("holds"))
    return bindings.select(*q.head).distinct()


#: Rows of a relation up to which it is sent to every task of a join.
SENT_ROWS = 200_000
#: Rows of all relations together from which names are joined as numbers.
NUMBERED_ROWS = 1_000_000
#: A node's name that a kind and a number give back.
_NUMBERED = r"^[a-z]+:(0|[1-9][0-9]{0,17})$"


@dataclass
class _Relation:
    """A written table of values of some variables, and how many rows and values of each it has."""

    rows: DataFrame
    path: str
    size: int
    values: dict[str, int]

    @classmethod
    def of(cls, rows: DataFrame) -> _Relation:
        rows, path = _written(rows)
        counts = rows.agg(F.count(F.lit(1)), *(F.approx_count_distinct(c) for c in rows.columns)).first()
        return cls(rows, path, counts[0], {c: max(1, n) for c, n in zip(rows.columns, counts[1:])})

    def joined_size(self, other: _Relation) -> float:
        out = float(self.size) * other.size
        for c in self.values.keys() & other.values.keys():
            out /= max(self.values[c], other.values[c])
        return out


def _numbered(relations: list[_Relation]) -> dict[str, str]:
    """Variables all of whose values are numbers of one kind, with that kind: those are joined as numbers, half as large."""
    kinds: dict[str, set[str | None]] = {}
    for r in relations:
        kind = lambda c: F.substring_index(c, ":", 1)
        found = r.rows.agg(*(f(c) for c in r.rows.columns for f in (lambda c: F.min(kind(c)), lambda c: F.max(kind(c)), lambda c: F.min(F.col(c).rlike(_NUMBERED))))).first()
        for i, c in enumerate(r.rows.columns):
            low, high, fits = found[3 * i : 3 * i + 3]
            kinds.setdefault(c, set()).add(low if low == high and fits else None)
    return {c: k for c, (k, *more) in kinds.items() if k is not None and not more}


def _joined(relations: list[_Relation], head: tuple[str, ...]) -> DataFrame:
    """All relations joined: of two that share a variable those with the fewest rows expected first, so that a rule whose
    atoms close a cycle joins both its sides before they meet."""
    spark = relations[0].rows.sparkSession
    numbers = _numbered(relations) if sum(r.size for r in relations) >= NUMBERED_ROWS else {}
    code = lambda rows: rows.select(*(F.substring_index(c, ":", -1).cast("long").alias(c) if c in numbers else c for c in rows.columns))
    rest = list(relations)
    coded: set[int] = set()
    while len(rest) > 1:
        pairs = [(x.joined_size(y), i, j) for j, y in enumerate(rest) for i, x in enumerate(rest[:j]) if x.values.keys() & y.values.keys()]
        if not pairs:
            break
        _, i, j = min(pairs)
        x, y = rest[i], rest[j]
        x, y = (x, y) if x.size >= y.size else (y, x)
        left, right = (r.rows if id(r) in coded else code(r.rows) for r in (x, y))
        met = left.join(F.broadcast(right) if y.size <= SENT_ROWS else right, sorted(x.values.keys() & y.values.keys()))
        rest = [r for r in rest if r is not x and r is not y]
        wanted = set(head).union(*(r.values for r in rest))
        out = met.select(*(c for c in met.columns if c in wanted)) if wanted & set(met.columns) else met
        if not rest:
            rest = [_Relation(out, "", 0, {})]
            coded.add(id(rest[0]))
            break
        own = _Relation.of(out)
        coded.add(id(own))
        rest.append(own)
        for r in (x, y):
            dropped(spark, r.path)
    found = None
    for r in rest:  # independent parts
        found = join_bindings(found, r.rows if id(r) in coded else code(r.rows))
    if head:
        found = found.select(*head).distinct()
    return found.select(*(F.concat(F.lit(f"{numbers[c]}:"), F.col(c).cast("string")).alias(c) if c in numbers else c for c in found.columns))


def answer_crpq(graph: Graph, q: Crpq, bound: dict[str, DataFrame] | None = None, labels: list[str] | None = None) -> DataFrame:
    """Head tuples by direct evaluation: atoms in order, each seeded by the values its y already has, then joined."""
    bound = bound or {}
    folded = fold_alphabet([a.regex for a in q.atoms], labels)
    found = [_Relation.of(values.select(F.col("node").alias(v)).distinct()) for v, values in bound.items()]
    for a, _ in plan_atoms(q, set(bound)):
        seeds = None
        for r in found:
            if a.y in r.values:
                own = r.rows.select(F.col(a.y).alias("node")).distinct()
                seeds = own if seeds is None else seeds.join(own, "node", "left_semi")
        found.append(_Relation.of(_pairs(answer(graph, language(a.regex, folded), folded, graph.nodes if seeds is None else seeds), a)))
        collected(graph.edges.sparkSession)
    rows = _joined(found, q.head)
    return rows if q.head else _headed(rows, q)


def rewrite_crpq(q: Crpq, views: dict[str, Regex], rewriting=saturated, labels: list[str] | None = None) -> dict[Atom, tuple[Dfa, Setting]]:
    """Each atom's exact rewriting over all atom languages of the views."""
    out = {}
    for a in q.atoms:
        s = setting(a.regex, views, labels)
        out[a] = (rewriting(s), s)
    return out


class AtomCache:
    """Pairs and ledger by symbol. policy: keep all; the last ``most`` symbols used (lru); or as many of them, the largest
    going first, as have ``most`` pairs together (size)."""

    def __init__(self, spark: SparkSession, policy: str = "all", most: int = 16):
        self.spark, self.policy, self.most = spark, policy, most
        self.languages: dict[str, Regex] = {}
        self._pairs: dict[str, DataFrame] = {}
        self._ledger: dict[str, DataFrame] = {}
        self._global: set[str] = set()
        #: by symbol (graph, language, labels, sources): pairs that are not stored but walked when they are asked for
        self._ways: dict[str, list[tuple[Graph, Dfa, tuple[str, ...], DataFrame]]] = {}
        self.hits = self.fills = self.cuts = 0

    def register(self, symbol: str, regex: Regex) -> None:
        self.languages[symbol] = regex

    def _touch(self, symbol: str) -> None:
        for store in (self._pairs, self._ledger):
            if symbol in store:
                store[symbol] = store.pop(symbol)
        if self.policy == "lru":
            while len(self._ledger) > self.most:
                self._forget(next(iter(self._ledger)))
        elif self.policy == "size":
            sizes = {x: pairs.count() for x, pairs in self._pairs.items()}
            while len(sizes) > 1 and sum(sizes.values()) > self.most:
                # the symbol in use stays; of equally large ones the one used longest ago goes
                largest = max((x for x in sizes if x != symbol), key=sizes.__getitem__)
                del sizes[largest]
                self._forget(largest)

    def _forget(self, symbol: str) -> None:
        for store in (self._pairs, self._ledger, self._ways):
            store.pop(symbol, None)
        self._global.discard(symbol)

    def put(self, symbol: str, pairs: DataFrame, sources: DataFrame | None) -> None:
        """Adds pairs complete for ``sources`` (column node); None: complete for all nodes."""
        pairs = cut(pairs.select("src", "dst").distinct())
        self._pairs[symbol] = pairs if symbol not in self._pairs else cut(self._pairs[symbol].unionByName(pairs).distinct())
        if sources is None:
            self._global.add(symbol)
            sources = pairs.select(F.col("src").alias("node"))
        self._known(symbol, sources)

    def put_ways(self, symbol: str, db: Graph, d: Dfa, labels: tuple[str, ...], sources: DataFrame) -> None:
        """As ``put`` with the answers of ``d`` from ``sources``, which are kept as the edges that lead to them."""
        self._ways.setdefault(symbol, []).append((db, d, labels, sources))
        self._known(symbol, sources)

    def _known(self, symbol: str, sources: DataFrame) -> None:
        own = cut(sources.select(F.col("node").alias("src")).distinct())
        self._ledger[symbol] = own if symbol not in self._ledger else cut(self._ledger[symbol].unionByName(own).distinct())
        self._touch(symbol)

    def pairs(self, symbol: str) -> DataFrame:
        stored = self._pairs.get(symbol)
        if symbol not in self._ways:
            return self.spark.createDataFrame([], "src string, dst string") if stored is None else stored
        for way in self._ways[symbol]:
            own = answer(*way)
            stored = own if stored is None else stored.unionByName(own)
        return stored.distinct()

    def ledger(self, symbol: str) -> DataFrame:
        return self._ledger.get(symbol, self.spark.createDataFrame([], "src string"))

    def is_global(self, symbol: str) -> bool:
        return symbol in self._global

    def is_local(self, symbol: str, node: str) -> bool:
        return self.is_global(symbol) or not self.ledger(symbol).where(F.col("src") == node).isEmpty()

    def misses(self, symbol: str, nodes: DataFrame) -> DataFrame:
        if self.is_global(symbol):
            return nodes.where("false")
        return nodes.join(self.ledger(symbol).select(F.col("src").alias("node")), "node", "left_anti")

    def view_graph(self) -> DataFrame:
        """The cached answers as edges labelled by their symbols."""
        out = self.spark.createDataFrame([], "src string, label string, dst string")
        for symbol in dict.fromkeys([*self._pairs, *self._ways]):
            out = out.unionByName(self.pairs(symbol).select("src", F.lit(symbol).alias("label"), "dst"))
        return out

    def constraints(self) -> DataFrame:
        """Locally complete answers as constraints on nodes: symbol, source, and its whole list of targets."""
        out = self.spark.createDataFrame([], "symbol string, src string, dst string")
        for symbol in self._ledger:
            out = out.unionByName(self.ledger(symbol).join(self.pairs(symbol), "src", "left").select(F.lit(symbol).alias("symbol"), "src", "dst"))
        return out


def is_globally_complete(pairs: DataFrame, reference: DataFrame) -> bool:
    return reference.select("src", "dst").exceptAll(pairs.select("src", "dst").distinct()).isEmpty()


def is_locally_complete(pairs: DataFrame, reference: DataFrame, node: str | None = None) -> bool:
    sources = pairs.select("src").distinct() if node is None else reference.sparkSession.createDataFrame([(node,)], "src string")
    own = reference.select("src", "dst").join(sources, "src", "left_semi")
    return own.join(pairs.select("src", "dst"), ["src", "dst"], "left_anti").isEmpty()


def answer_and_cache(atom: Atom, rewriting: Dfa, s: Setting, seeds: DataFrame, db: Graph, cache: AtomCache, bound: DataFrame | None = None, stop: str = "covers", symbol: str | None = None) -> DataFrame:
    """Pairs (src, dst) of an atom for ``seeds``, walking cached symbols where the cache is complete and filling it where not.

    ``bound``: values that z already has (column node); None: unbound. A source whose found targets cover them stops
    early (``stop="equal"``: only if they are the same set) and is not cached; sources that run to the end are complete,
    empty answers included, and are cached under ``symbol`` if one is given.
    """
    spark = db.edges.sparkSession
    d = useful(rewriting)
    if bound is None and cache.policy == "all" and _walks_through(d, s, db):
        return _answer_through(d, s, seeds, db, cache, symbol)
    names = [x for x in symbols_of(d) if x in s.views]
    labels = [x for x in symbols_of(d) if x not in s.views]
    arcs = transitions(spark, d, tuple(s.views))
    own_moves = as_symbols(db.walked, s.labels, labels) if labels else None
    targets = cut(bound.select(F.col("node").alias("dst")).distinct()) if bound is not None else None
    need = targets.count() if targets is not None else 0
    ends = sorted(d.finals)
    walked = Grown(_start(seeds))
    frontier, stopped = walked.rows(), None
    # pairs found so far, and for each source how many of them are wanted and how many there are: kept up by new pairs only
    found = counts = None
    while not frontier.isEmpty():
        if targets is not None and need:
            new = frontier.where(F.col("state").isin(*ends)).select("src", F.col("node").alias("dst")).distinct()
            new = found.add(new.join(found.rows(), ["src", "dst"], "left_anti")) if found is not None else (found := Grown(new)).rows()
            own = new.join(targets.withColumn("wanted", F.lit(1)), "dst", "left").groupBy("src").agg(F.count("wanted").alias("n"), F.count("*").alias("m"))
            counts = cut(own if counts is None else counts.unionByName(own).groupBy("src").agg(F.sum("n").alias("n"), F.sum("m").alias("m")))
            full = counts.where(F.col("n") == need)
            done = cut((full if stop == "covers" else full.where("m = n")).select("src"))
            stopped = done if stopped is None else cut(stopped.unionByName(done).distinct())
            frontier = frontier.join(done, "src", "left_anti")
        moves = own_moves
        for name in names:
            states = [p for p, a in enumerate(d.arcs) if name in a]
            asked = cut(frontier.where(F.col("state").isin(*states)).select("node").distinct())
            missing = cut(cache.misses(name, asked))
            n_missing = missing.count()
            cache.hits += asked.count() - n_missing
            if n_missing:
                cache.fills += n_missing
                cache.put(name, answer(db, s.views[name], s.labels, missing), missing)
            own = cache.pairs(name).select("src", F.lit(name).alias("sym"), "dst")
            moves = own if moves is None else moves.unionByName(own)
        if moves is None:
            break
        frontier = walked.add(step(frontier, arcs, moves).join(walked.rows(), ["src", "node", "state"], "left_anti"))
    known = walked.rows()
    pairs = finals_of(known, d)
    complete = seeds.select("node").distinct()
    if stopped is not None:
        cache.cuts += stopped.count()
        complete = complete.join(stopped.select(F.col("src").alias("node")), "node", "left_anti")
    if symbol is not None:
        cache.put(symbol, pairs.join(complete.select(F.col("node").alias("src")), "src", "left_semi"), complete)
    return pairs if targets is None else pairs.join(targets, "dst", "left_semi").select("src", "dst")


def _walks_through(d: Dfa, s: Setting, db: Graph) -> bool:
    """Whether cached symbols are walked by their own labels: finite languages over more edges than a driver may hold, of
    which pairs may be many times as many."""
    used = [s.views[x] for x in symbols_of(d) if x in s.views]
    return bool(used) and all(map(is_finite, (d, *used))) and db.walked.limit(LOCAL_EDGES + 1).count() > LOCAL_EDGES


def _answer_through(d: Dfa, s: Setting, seeds: DataFrame, db: Graph, cache: AtomCache, symbol: str | None) -> DataFrame:
    """As ``answer_and_cache`` for an unbound z. Which sources a symbol is asked for depends on the (node, state) reached, so
    they are found without the walk's own sources; those that the cache is not complete for become so, as ways."""
    spark, names = db.edges.sparkSession, [x for x in symbols_of(d) if x in s.views]
    asking = {p for p, a in enumerate(d.arcs) if any(x in names for x in a)}
    arcs, before, size = through_views(d, s), set(asking), -1
    while size < len(before):  # only states that lead to one that asks are walked into
        size = len(before)
        before |= {p for p, _, q in arcs if q in before}
    arcs = sorted(a for a in arcs if a[2] in before)
    live = sorted({x for _, x, _ in arcs})
    moves = as_symbols(db.walked, s.labels, live) if live else db.edges.select("src", F.col("label").alias("sym"), "dst").where("false")
    reached = cut(covered(cut(moves), spark.createDataFrame(arcs, "state int, sym string, next int"), _start(seeds)).where(F.col("state").isin(*asking)))
    for name in names:
        states = [p for p, a in enumerate(d.arcs) if name in a]
        asked = reached.where(F.col("state").isin(*states)).select("node").distinct()
        missing = cut(cache.misses(name, asked))
        n_missing = missing.count()
        cache.hits += asked.count() - n_missing
        if n_missing:
            cache.fills += n_missing
            cache.put_ways(name, db, s.views[name], s.labels, missing)
    pairs = answer(db, minimize(determinize(expand(d, s), s.labels)), s.labels, seeds.select("node").distinct())
    if symbol is not None:
        pairs = cut(pairs)
        cache.put(symbol, pairs, seeds.select("node").distinct())
    return pairs


class Session:
    """A sequence of conjunctive queries that share one cache; every distinct atom language becomes a cached symbol."""

    def __init__(self, db: Graph, labels: list[str], policy: str = "all", most: int = 16):
        self.db, self.labels = db, labels
        self.cache = AtomCache(db.edges.sparkSession, policy, most)
        self.log: list[dict] = []

    def _symbol(self, r: Regex) -> str:
        for name, known in self.cache.languages.items():
            if known == r:
                return name
        name = f"e{len(self.cache.languages) + 1}"
        self.cache.register(name, r)
        return name

    def run(self, q: Crpq | str, bound: dict[str, DataFrame] | None = None, stop: str = "covers") -> DataFrame:
        q = parse_crpq(q) if isinstance(q, str) else q
        bound = bound or {}
        before = (self.cache.hits, self.cache.fills, self.cache.cuts)
        views = {n: r for n, r in self.cache.languages.items() if n in self.cache._ledger}
        found: DataFrame | None = None
        for v, values in bound.items():
            found = join_bindings(found, values.select(F.col("node").alias(v)).distinct())
        for a, mode in plan_atoms(q, set(bound)):
            s = setting(a.regex, views, self.labels, on_epsilon="strip")
            seeds = found.select(F.col(a.y).alias("node")).distinct() if found is not None and a.y in found.columns else self.db.nodes
            limit = found.select(F.col(a.z).alias("node")).distinct() if found is not None and a.z in found.columns and a.z != a.y else None
            pairs = cut(answer_and_cache(a, saturated(s), s, seeds, self.db, self.cache, limit, stop, self._symbol(a.regex)))
            found = cut(join_bindings(found, _pairs(pairs, a)))
        self.log.append({"query": len(self.log) + 1, "hits": self.cache.hits - before[0], "fills": self.cache.fills - before[1], "cuts": self.cache.cuts - before[2]})
        return _headed(found, q)


__all__ = ["Atom", "AtomCache", "Crpq", "Session", "Stats", "answer_and_cache", "answer_crpq", "parse_crpq", "plan_atoms", "reach", "rewrite_crpq"]
