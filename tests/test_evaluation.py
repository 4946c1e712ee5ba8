import pytest

from pathviews.lang.regex import RegexError
from pathviews.operators import conjunctive as K
from pathviews.operators import reach as E
from pathviews.plans import rewriting as P
from pathviews.sources.graphs import Graph, load_graph, toy
from pathviews.sources.shared import cut


def pairs(df):
    return {(r.src, r.dst) for r in df.collect()}


EDGES = [("a", "r", "b"), ("b", "s", "c"), ("c", "r", "a"), ("a", "r", "a"), ("b", "r", "c"), ("a", "s", "b"), ("d", "s", "a")]


@pytest.mark.parametrize("query", ["r*", "r.s", "(r.s)*", "_._", "r.r + s", "(r+s)^+.s", "!", "()"])
def test_plans_agree_on_cycles_loops_and_parallel_labels(spark, query):
    g = toy(spark, EDGES, ["lonely"])
    s = P.setting(query, {}, ["r", "s"])
    local = pairs(E.answer(g, s.query, s.labels, method="local"))
    assert local == pairs(E.answer(g, s.query, s.labels, method="loop"))
    if query in ("r*", "()", "(r.s)*"):
        assert ("lonely", "lonely") in local


@pytest.mark.parametrize("query,views", [("r.s.r", {"v": "r.s"}), ("(r.s)*", {"v": "r.s"}), ("r.(r+s)*", {"v": "(r+s)^+"}), ("s.r + r.r.r", {"v": "r.r", "w": "s"})])
def test_lazy_equals_direct_under_all_options(spark, query, views):
    g = toy(spark, EDGES, ["lonely"])
    s = P.setting(query, views, ["r", "s"])
    stored = E.materialize(g, s)
    direct = pairs(E.answer(g, s.query, s.labels))
    logs = set()
    for prefetch in (True, False):
        for fetch in ("all", "needed"):
            for method in ("auto", "loop"):
                got, log = E.answer_lazy(P.saturated(s), stored, g, s, None, prefetch, fetch, method)
                assert pairs(got) == direct
                logs.add((prefetch, log.first()["fetched"]))
    assert len(logs) == 2  # neither plan nor granularity changes what is fetched
    assert E.check_views(stored, g, s).count() == 0


def test_empty_graph(spark):
    g = toy(spark, [("a", "r", "b")])
    empty = Graph(g.nodes.where("false"), g.edges.where("false"))
    s = P.setting("r*", {}, ["r"])
    assert pairs(E.answer(empty, s.query, s.labels)) == set()
    assert pairs(E.answer(empty, s.query, s.labels, method="loop")) == set()


def test_unrolled_and_paths(spark):
    g = toy(spark, EDGES)
    s = P.setting("r.s + r.r.s + s", {}, ["r", "s"])
    moves = E.as_symbols(g.edges, s.labels, ["r", "s"])
    assert pairs(E.answer_unrolled(moves, s.query, g.nodes)) == pairs(E.answer(g, s.query, s.labels))
    words = {(r.src, r.dst): r.word for r in E.answer_with_path(g, s.query, s.labels, g.nodes).collect()}
    assert words["a", "b"] == "s" and words["a", "c"] == "r.s"
    with pytest.raises(ValueError):
        E.answer_unrolled(moves, P.language("r*", ("r", "s")), g.nodes)


def test_long_walks_are_whole_and_old_parts_go(spark, monkeypatch):
    from pathviews.sources import shared

    gone = []
    monkeypatch.setattr(shared, "dropped", lambda spark, path, real=shared.dropped: (gone.append(path), real(spark, path)))
    n = 40
    g = toy(spark, [(f"n{i}", "r", f"n{i + 1}") for i in range(n)])
    s = P.setting("r^+", {}, ["r"])
    seeds = spark.createDataFrame([("n0",)], "node string")
    words = {r.dst: r.word for r in E.answer_with_path(g, s.query, s.labels, seeds).collect()}
    assert words == {f"n{i}": ".".join("r" * i) for i in range(1, n + 1)}
    assert len(gone) >= 20  # written parts are merged and deleted as the walk goes on
    assert pairs(E.answer(g, s.query, s.labels, seeds, "loop")) == {("n0", f"n{i}") for i in range(1, n + 1)}


def test_both_plans_on_both_sides_of_the_bound(spark, small, monkeypatch):
    g = load_graph(spark, small, "click")
    d = P.language("signup.(view+click)*.purchase", ("signup", "view", "click", "purchase"))
    labels = ("signup", "view", "click", "purchase")
    below = pairs(E.answer(g, d, labels))
    monkeypatch.setattr(E, "LOCAL_EDGES", 3)
    assert pairs(E.answer(g, d, labels)) == below


def test_starts_beyond_the_horizon_are_forgotten():
    import pandas as pd

    from pathviews.streaming import chains as Z

    class Held:
        exists, value, hasTimedOut, mark = False, None, False, 0
        get = property(lambda self: self.value)

        def getCurrentWatermarkMs(self):
            return self.mark

        def update(self, value):
            self.exists, self.value = True, value

        def remove(self):
            self.exists = False

        def setTimeoutTimestamp(self, at):
            assert at > self.mark

    run = Z.stepper(P.language("_*.stop", ("go", "stop")), horizon=10)
    held, found = Held(), []
    for i, at in enumerate((1, 5, 30, 32)):
        held.mark = at * 1000
        events = pd.DataFrame([(i, 7, "stop" if i == 3 else "go", at * 1_000_000)], columns=["event_id", "user_id", "event_type", "micros"])
        found += [tuple(r) for part in run((7,), iter([events]), held) for r in part.itertuples(index=False)]
    assert found == [("e:2", "e:3")]


def test_plan_broadcasts_arcs_and_has_no_product(spark, small):
    g = load_graph(spark, small, "trade")
    d = P.language("placed.contains", ("placed", "contains"))
    plan = E.step(cut(E._start(g.nodes)), E.transitions(spark, d), E.as_symbols(g.edges, ("placed", "contains"), ["placed", "contains"]))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "CartesianProduct" not in plan and "BroadcastNestedLoop" not in plan
    assert "customer.parquet" not in plan  # labels that no arc reads are not scanned


def test_bound_values_cut_and_cache(spark):
    g = toy(spark, [("a", "r", "b"), ("b", "r", "c")], ["d"])
    s = P.setting("r^+", {}, ["r"])
    node = lambda *xs: spark.createDataFrame([(x,) for x in xs], "node string")
    for targets, stop, answers, cached in ((["b"], "covers", {("a", "b")}, False), (["c"], "equal", {("a", "c")}, True), (["b", "d"], "covers", {("a", "b")}, True)):
        cache = K.AtomCache(spark)
        got = K.answer_and_cache(K.Atom("y", P.parse_regex("r^+"), "z"), P.saturated(s), s, node("a"), g, cache, node(*targets), stop, "e")
        assert pairs(got) == answers and cache.is_local("e", "a") == cached
    cache = K.AtomCache(spark)
    assert pairs(K.answer_and_cache(K.Atom("y", P.parse_regex("r^+"), "z"), P.saturated(s), s, node("a"), g, cache, None, "covers", "e")) == {("a", "b"), ("a", "c")}
    assert cache.is_local("e", "a")


def test_bad_rules():
    for text in ("Q(x) : x <r> y", "Q(w) :- x <r> y", "Q(x) :- x r y"):
        with pytest.raises(RegexError):
            K.parse_crpq(text)


def test_disconnected_atoms_and_repeated_variables(spark):
    g = toy(spark, [("a", "r", "a"), ("a", "r", "b"), ("c", "s", "d")])
    got = K.answer_crpq(g, K.parse_crpq("Q(x, y) :- x <r> x, y <s> z"))
    assert {tuple(r) for r in got.collect()} == {("a", "c")}


def test_stream_equals_batch_on_small_events(spark, small, tmp_path):
    from pathviews.streaming import chains as Z

    d = P.language("view.(click+view)*.purchase", ("view", "click", "purchase"))
    got = pairs(Z.run_once(spark, small, d, str(tmp_path / "s"), parts=3))
    assert got == pairs(E.answer(load_graph(spark, small, "click"), d, ("view", "click", "purchase")))


def test_edges_bucketed(spark, tmp_path):
    from pathviews.sources.graphs import write_edges

    g = toy(spark, EDGES)
    write_edges(g.edges, str(tmp_path / "b"), buckets=4, table="bucketed_edges")
    assert spark.table("bucketed_edges").select("src", "label", "dst").exceptAll(g.edges).isEmpty()


def test_nearest_are_exact_over_many_blocks(spark, tmp_path, monkeypatch):
    import numpy as np

    from pathviews.sources import graphs

    monkeypatch.setattr(graphs, "NEAR_EXACT_ROWS", 10, raising=False)
    monkeypatch.setattr(graphs, "NEAR_BLOCK_ROWS", 32, raising=False)
    x = np.random.default_rng(5).normal(size=(150, 64)).astype("float32")
    rows = [(i, x[i].tolist(), i % 3) for i in range(len(x))]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    unit = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    cos = unit @ unit.T
    np.fill_diagonal(cos, -2)
    want = {(f"v:{i}", "near_same" if i % 3 == j % 3 else "near_other", f"v:{j}") for i in range(len(x)) for j in np.argsort(-cos[i])[:3]}
    assert {tuple(r) for r in graphs.near(spark, str(tmp_path)).edges.select("src", "label", "dst").collect()} == want


def test_quotes_and_copies_equal_sql_on_odd_texts(spark, tmp_path):
    """Items whose ends touch other characters, items of few words, items over line ends, and null texts."""
    import duckdb

    from pathviews.oracle import GRAPH_SQL
    from pathviews.sources.graphs import corpus

    long = "one two three\nfour  five six seven eight"
    docs = [(1, f"x{long}y"), (2, f'"{long}".'), (3, long), (4, None), (5, None), (6, "a short bit"), (7, "ashort bite"), (8, "one two three four five six seven eight"), (9, "")]
    spark.createDataFrame([(i, t, "s", "l", len(t or "")) for i, t in docs], "doc_id long, text string, source string, lang string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(0, long), (1, "short bit"), (2, None)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    con = duckdb.connect()
    for name in ("documents", "benchmark", "labels"):
        con.sql(f"CREATE VIEW {name} AS SELECT * FROM '{tmp_path}/{name}.parquet/*.parquet'")
    got = {tuple(r) for r in corpus(spark, str(tmp_path)).edges.collect()}
    assert got == set(con.sql(GRAPH_SQL["corpus"]).fetchall())
    assert {x for x in got if x[1] == "quotes"} >= {("doc:1", "quotes", "item:0"), ("doc:7", "quotes", "item:1")}


def test_nearest_with_copies_and_odd_vectors_by_blocks(spark, tmp_path, monkeypatch):
    """Regular vectors meet as matrices, copies tie by id, and vectors without a direction give the plain path's rows."""
    import random

    from pathviews.sources import graphs

    monkeypatch.setattr(graphs, "NEAR_BLOCK_ROWS", 16)
    rng = random.Random(3)
    kinds = [[rng.choice([-1.0, 0.5, 1.0, 2.0]) for _ in range(4)] for _ in range(12)]
    rows = [(i, kinds[0] if i % 2 else rng.choice(kinds), i % 3) for i in range(90)] + [(90, None, 1), (91, [1.0, 2.0], 1), (92, [float("nan")] * 4, 0)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    v = spark.read.parquet(f"{tmp_path}/embeddings.parquet")
    from pyspark.sql import Window as W
    from pyspark.sql import functions as F

    place = F.row_number().over(W.partitionBy("a").orderBy(F.desc("s"), "b"))
    want = graphs._plain_nearest(v, v, 3).withColumn("place", place).where("place <= 3").select(F.concat(F.lit("v:"), "a"), F.concat(F.lit("v:"), "b"))
    assert {tuple(r) for r in graphs.near(spark, str(tmp_path)).edges.select("src", "dst").collect()} == {tuple(r) for r in want.collect()}


@pytest.mark.parametrize("query", ["r*", "(r.s)*", "(r+s)^+.s", "s.r*.s", "r.(r+s)*"])
@pytest.mark.parametrize("bound", [0, 10_000_000])
def test_rows_shared_by_a_class_are_the_walked_ones(spark, monkeypatch, query, bound):
    """A class that many sources lead to is found once: rows, counts and answers are those of a walk from each."""
    monkeypatch.setattr(E, "HUB_WAYS", 1)
    monkeypatch.setattr(E, "LOCAL_EDGES", bound)
    g = toy(spark, [*EDGES, ("e", "r", "d"), ("c", "s", "f"), ("f", "r", "f"), ("e", "s", "h"), ("h", "s", "k")], ["lonely"])
    s = P.setting(query, {}, ["r", "s"])
    d = E.useful(s.query)
    moves = cut(E.as_symbols(g.edges, s.labels, E.symbols_of(d)))
    want = {tuple(r) for r in E.reach(moves, d, g.nodes, "loop").collect()}
    found = E.factored(moves, d, g.nodes)
    assert found.sources is not None
    rows = [tuple(r) for r in found.rows().select("src", "node", "state").collect()]
    assert len(rows) == len(set(rows)) and set(rows) == want
    assert {(r.state, r.reach_rows) for r in found.counts().collect()} == {(q, sum(x[2] == q for x in want)) for q in {x[2] for x in want}}
    got = [(r.src, r.dst) for r in found.pairs().collect()]
    assert len(got) == len(set(got)) and set(got) == {(x, y) for x, y, q in want if q in d.finals}


@pytest.mark.parametrize("query,views", [("(r.s)*.r", {"v": "r.s"}), ("r.(r+s)*", {"v": "(r+s)^+"}), ("s.r + r.r.r", {"v": "r.r", "w": "s"})])
def test_fetches_are_counted_without_the_pairs_of_views(spark, query, views):
    g = toy(spark, EDGES, ["lonely"])
    s = P.setting(query, views, ["r", "s"])
    d, stored = P.saturated(s), cut(E.materialize(g, s))
    for seeds in (None, g.nodes.where("node = 'd'")):
        for prefetch in (True, False):
            log = E.answer_lazy(d, stored, g, s, seeds, prefetch, parts="fetched")[1]
            assert E.fetched_through(d, g, s, seeds, prefetch).first()["fetched"] == log.first()["fetched"]


def test_fetches_need_no_stored_views(spark, small, monkeypatch):
    from pathviews.registry import evaluation

    monkeypatch.setattr(evaluation, "stored", lambda *_: pytest.fail("pairs of views were stored"))
    assert evaluation.run_workload(spark, small, "w06", parts="fetched")[1].first()["fetched"] > 0


def test_views_as_the_square_of_a_group_are_not_stored(spark, small, monkeypatch):
    from pathviews.registry import evaluation

    expected = pairs(evaluation.run_workload(spark, small, "w06", plan="loop", parts="answers")[0])
    monkeypatch.setattr(evaluation, "stored", lambda *_: pytest.fail("pairs of nav.listed were stored"))
    assert expected and pairs(evaluation.run_workload(spark, small, "w06", parts="answers")[0]) == expected


def test_finished_steps_leave_the_drivers_heap(spark, monkeypatch):
    from pathviews.sources import shared

    jvm = spark._jvm
    ref = jvm.java.lang.ref.WeakReference(jvm.java.lang.Object())
    monkeypatch.setattr(shared, "COLLECT_S", 0.0)
    assert cut(spark.range(3)).count() == 3
    assert ref.get() is None


@pytest.mark.parametrize("query", ["r.s", "r.s + r.r.s + s", "() + s.r", "(r+s).(r+s).r", "!"])
@pytest.mark.parametrize("seeds", ["true", "node <> 'a'"])
def test_answers_of_few_ends_are_walked_from_the_ends(spark, monkeypatch, query, seeds):
    """a finite language keeps the ends of paths as bits, so no pairs of its middle are made."""
    g = toy(spark, [*EDGES, *((f"x{i}", "r", "b") for i in range(70)), *((f"y{i}", "s", f"z{i}") for i in range(70)), *((f"z{i}", "r", "a") for i in range(70))], ["lonely"])
    s = P.setting(query, {}, ["r", "s"])
    start = g.nodes.where(seeds)
    want = pairs(E.answer(g, s.query, s.labels, start, "local"))
    monkeypatch.setattr(E, "LOCAL_EDGES", 0)
    d, moves = E.useful(s.query), cut(E.as_symbols(g.edges, s.labels, ["r", "s"]))
    ends = sorted({r.dst for r in moves.collect()})
    got = [(r.src, r.dst) for r in E._pairs_from_ends(moves, d, start, ends).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    assert pairs(E.answer(g, s.query, s.labels, start)) == want


def test_stored_views_are_not_written_again(spark, monkeypatch):
    """the local graph of lazy evaluation reads views where they are, and labels that no arc reads stay away."""
    from pathviews.operators import reach

    g = toy(spark, [*EDGES, ("a", "other", "b")], [])
    s = P.setting("r.s", {"v": "r"}, ["r", "s", "other"])
    stored, written = cut(E.materialize(g, s)), []
    monkeypatch.setattr(reach, "cut", lambda df, real=reach.cut: (written.append(df), real(df))[1])
    got, _ = E.answer_lazy(P.saturated(s), stored, g, s, None, method="loop", parts="answers")
    labels = {r[0] for df in written for c in ("label", "sym") if c in df.columns for r in df.select(c).distinct().collect()}
    assert labels == {"s"}
    assert pairs(got) == pairs(E.answer(g, s.query, s.labels))


def test_cached_symbols_of_many_pairs_are_kept_as_ways(spark, monkeypatch):
    """beyond the bound no pairs of the symbol are stored, and answers, ledger and pairs are the same."""
    g = toy(spark, EDGES, ["lonely"])
    s = P.setting("r.r.s", {"e1": "r.r"}, ["r", "s"])
    atom, seeds = K.Atom("y", P.parse_regex("r.r.s"), "z"), g.nodes.where("node <> 'd'")
    found = []
    for bound in (10_000, 0):
        monkeypatch.setattr(K, "LOCAL_EDGES", bound)
        cache = K.AtomCache(spark)
        got = K.answer_and_cache(atom, P.saturated(s), s, seeds, g, cache)
        found.append((pairs(got), pairs(cache.pairs("e1")), cache.fills, cache.hits, {r.src for r in cache.ledger("e1").collect()}))
    assert found[0] == found[1] and found[0][1] and "e1" in cache._ways and "e1" not in cache._pairs


def test_sides_of_a_cycle_are_joined_before_they_meet(spark, monkeypatch):
    """names are joined as numbers, and no join is larger than the answer needs."""
    monkeypatch.setattr(K, "NUMBERED_ROWS", 0)
    edges = [(f"c:{i}", "placed", f"p:{j}") for i in range(4) for j in range(i, 6)] + [(f"p:{j}", "sold", f"s:{k}") for j in range(6) for k in range(5)]
    edges += [(f"c:{i}", "lives", f"n:{i % 2}") for i in range(4)] + [(f"s:{k}", "based", f"n:{k % 2}") for k in range(5)]
    got = K.answer_crpq(toy(spark, edges), K.parse_crpq("Q(c, s) :- c <placed> p, p <sold> s, s <based> n, c <lives> n"))
    assert sorted(map(tuple, got.collect())) == sorted((f"c:{i}", f"s:{k}") for i in range(4) for k in range(5) if i % 2 == k % 2)


@pytest.mark.parametrize("name", ["w06b_views_suffice", "e02_views_alone", "e03_lazy_evaluation_w06", "w11_corpus_quotes"])
def test_views_are_stored_as_steps(spark, small, monkeypatch, name):
    """no pairs of views are made, and answers are those of the query itself."""
    from pathviews.registry import evaluation

    monkeypatch.setattr(evaluation.E, "materialize", lambda *_, **__: pytest.fail("pairs of views were made"))
    short = next(w for w in ("w06b", "w06", "w11") if w in name or name == "e02_views_alone")
    got = evaluation.QUERIES[name](spark, small)
    assert pairs(got) == pairs(evaluation.run_workload(spark, small, short, "direct", parts="answers")[0])


def test_fetches_over_steps_are_those_over_pairs(spark):
    """what a rewriting fetches is found once, without pairs of views."""
    g = toy(spark, EDGES, ["lonely"])
    for query, views in (("(r.s)*.r", {"v": "r.s"}), ("r.(r+s)*", {"v": "(r+s)^+"}), ("s.r + r.r.r", {"v": "r.r", "w": "s"})):
        s = P.setting(query, views, ["r", "s"])
        d, stored, steps = P.saturated(s), cut(E.materialize(g, s)), E.stored_steps(g, s)
        own, over = E.over_steps(d, s)
        for prefetch in (True, False):
            want = E.answer_lazy(d, stored, g, s, None, prefetch, parts="fetched")[1].first()
            asked = E.asked_nodes(own, steps, g, over)
            assert E.answer_lazy(own, steps, g, over, None, prefetch, parts="fetched", asked=asked)[1].first() == want


@pytest.mark.parametrize("bound", [0, 1_000])
def test_walks_without_sources_are_the_same_in_one_task(spark, monkeypatch, bound):
    monkeypatch.setattr(E, "COVERED_ROWS", bound)
    moves = spark.createDataFrame([("a", "r", "b"), ("b", "s", "a"), ("b", "r", "c"), ("d", "r", "a")], "src string, sym string, dst string")
    arcs = spark.createDataFrame([(0, "r", 1), (0, "r", 2), (1, "s", 0)], "state int, sym string, next int")
    starts = spark.createDataFrame([("a", 0), ("lonely", 0), ("lonely", 0), ("b", 7)], "node string, state int")
    got = sorted(map(tuple, E.covered(cut(moves), arcs, starts).collect()))
    assert got == [("a", 0), ("b", 1), ("b", 2), ("b", 7), ("lonely", 0)]


def test_every_class_is_walked_once(spark, monkeypatch):
    """F7, F8: beside the largest class, others are found too, and rows between units don't grow with their members."""
    monkeypatch.setattr(E, "HUB_WAYS", 1)
    g = toy(spark, [(f"{k}{i}", "r", f"{k}{(i + 1) % 9}") for k in "abc" for i in range(9)] + [(f"{k}0", "r", f"{k}{i}") for k in "abc" for i in range(9)] + [("a0", "r", "b0")])
    d = E.useful(P.setting("r*", {}, ["r"]).query)
    found = E.factored(cut(E.as_symbols(g.edges, ("r",), ["r"])), d, g.nodes)
    assert found.found.count() == 4 and found.sources.select("unit").distinct().count() == 3
    got = [tuple(r) for r in found.pairs().collect()]
    assert len(got) == len(set(got)) == 9 * 9 * 4


def test_quotes_meet_by_an_inner_token(spark, tmp_path):
    """no windows of words are made; items of two to four words, repeated spaces and cut words are found as SQL finds them."""
    import duckdb

    from pathviews.sources import graphs

    texts = ["one two  three four five", "xone twoy", "alone  more", None, "", "stone two three fourth", "one\ttwo three"]
    spark.createDataFrame([(i, x, "s", "en") for i, x in enumerate(texts)], "doc_id long, text string, source string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(0, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    items = ["one two", "ne two th", "one  more", "two  three four", "e two three four", "five", "one\ttwo t", "none of these words"]
    spark.createDataFrame(list(enumerate(items)), "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    edges = graphs.corpus(spark, str(tmp_path)).edges.where("label = 'quotes'")
    con = duckdb.connect()
    for name in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{tmp_path}/{name}.parquet/*.parquet'")
    want = con.sql("SELECT 'doc:' || doc_id, 'item:' || item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)").fetchall()
    assert want and sorted((r.src, r.dst) for r in edges.collect()) == sorted(want)
    assert "sequence(" not in edges._jdf.queryExecution().optimizedPlan().toString()
