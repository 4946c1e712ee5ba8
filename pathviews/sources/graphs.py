"""The edge-labelled graphs on the given tables, and readers and writers of edge lists.

A graph is a node table (``node``) and an edge table (``src``, ``label``, ``dst``, distinct). Nodes are strings, a letter for
the kind and the key. Navigation is forward only, so inverse edges are labels of their own.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pathviews.sources.shared import cut

EDGE_COLUMNS = ("src", "label", "dst")
EDGE_SCHEMA = "src string, label string, dst string"


@dataclass
class Graph:
    nodes: DataFrame
    edges: DataFrame
    #: The edges, some perhaps more than once: what a walk may read, as it drops what it has found before.
    rows: DataFrame | None = None

    @property
    def walked(self) -> DataFrame:
        return self.edges if self.rows is None else self.rows

    def where(self, condition: Column | str) -> Graph:
        """Only the edges that satisfy a condition; nodes stay."""
        return Graph(self.nodes, self.edges.where(condition), None if self.rows is None else self.rows.where(condition))

    def relabel(self, label: Column) -> Graph:
        """Edges with new labels, for predicates on edges folded into labels; a null label drops the edge."""
        return Graph(self.nodes, self.edges.select("src", label.alias("label"), "dst").where("label is not null").distinct())

    def only(self, labels: Iterable[str]) -> Graph:
        """Label pruning: a filter that reaches a partitioned or columnar scan."""
        return self.where(F.col("label").isin(*labels))


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def node_id(kind: str, key: str | Column) -> Column:
    return F.concat(F.lit(f"{kind}:"), (F.col(key) if isinstance(key, str) else key).cast("string"))


def decode(node: Column) -> Column:
    """Kind and key of a node, as a struct."""
    return F.struct(F.substring_index(node, ":", 1).alias("kind"), F.regexp_replace(node, "^[^:]*:", "").alias("key"))


def _edges(parts: Iterable[tuple[DataFrame, Column, str | Column, Column]]) -> DataFrame:
    return _edge_rows(parts).distinct()


def _edge_rows(parts: Iterable[tuple[DataFrame, Column, str | Column, Column]]) -> DataFrame:
    out = None
    for df, src, label, dst in parts:
        own = df.select(src.alias("src"), (F.lit(label) if isinstance(label, str) else label).alias("label"), dst.alias("dst"))
        out = own if out is None else out.unionByName(own)
    return out.where("src is not null and label is not null and dst is not null")


def _nodes(*parts: DataFrame) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.where("node is not null").distinct()


def chain_edges(df: DataFrame, by: list[str], order: list[str], node: Column, label: Column) -> DataFrame:
    """Edges from each row to the next of its group, labelled by the next row's label."""
    w = W.partitionBy(*by).orderBy(*order)
    rows = df.select(*dict.fromkeys([*by, *order]), node.alias("_node"), label.alias("_label"))
    found = rows.select(F.col("_node").alias("src"), F.lead("_label").over(w).alias("label"), F.lead("_node").over(w).alias("dst"))
    return found.where("dst is not null and label is not null")


def trade(spark: SparkSession, sf_dir: str) -> Graph:
    t = lambda name: load_table(spark, sf_dir, name)
    nation, customer, supplier, orders, lines = t("nation"), t("customer"), t("supplier"), t("orders"), t("lineitem")
    r, n, c, s, o, p = (node_id(k, x) for k, x in (("r", "n_regionkey"), ("n", "n_nationkey"), ("c", "c_custkey"), ("s", "s_suppkey"), ("o", "o_orderkey"), ("p", "l_partkey")))
    rows = _edge_rows([
        (nation, n, "in_region", r), (nation, r, "has_nation", n),
        (customer, c, "lives_in", node_id("n", "c_nationkey")), (customer, node_id("n", "c_nationkey"), "has_customer", c),
        (supplier, s, "based_in", node_id("n", "s_nationkey")), (supplier, node_id("n", "s_nationkey"), "hosts", s),
        (orders, node_id("c", "o_custkey"), "placed", o), (orders, o, "placed_by", node_id("c", "o_custkey")),
        (lines, node_id("o", "l_orderkey"), "contains", p), (lines, p, "sold_by", node_id("s", "l_suppkey")),
        (lines, node_id("o", "l_orderkey"), "ships_from", node_id("s", "l_suppkey")),
    ])
    nodes = _nodes(
        t("region").select(node_id("r", "r_regionkey").alias("node")), nation.select(n.alias("node")), customer.select(c.alias("node")),
        supplier.select(s.alias("node")), orders.select(o.alias("node")), t("part").select(node_id("p", "p_partkey").alias("node")),
    )
    return Graph(nodes, rows.distinct(), rows)


def click(spark: SparkSession, sf_dir: str, max_gap: float | None = None, label: Column | None = None) -> Graph:
    """Event to next event of the same user, labelled by the next event's type; optionally only within ``max_gap`` seconds."""
    events = load_table(spark, sf_dir, "events")
    node = node_id("e", "event_id")
    if max_gap is None:
        edges = chain_edges(events, ["user_id"], ["ts", "event_id"], node, label if label is not None else F.col("event_type"))
    else:
        w = W.partitionBy("user_id").orderBy("ts", "event_id")
        seconds = (F.unix_micros(F.lead(F.col("ts").cast("timestamp")).over(w)) - F.unix_micros(F.col("ts").cast("timestamp"))) / 1e6
        found = events.select(node.alias("src"), F.lead("event_type").over(w).alias("label"), F.lead(node).over(w).alias("dst"), seconds.alias("gap"))
        edges = found.where(f"dst is not null and gap <= {float(max_gap)}").select(*EDGE_COLUMNS)
    return Graph(_nodes(events.select(node.alias("node"))), edges)


def links(html: str | Column) -> Column:
    """Targets of a page's links."""
    return F.regexp_extract_all(F.col(html) if isinstance(html, str) else html, F.lit(r'<a href="([^"]*)"'), F.lit(1))


def web(spark: SparkSession, sf_dir: str) -> Graph:
    pages = load_table(spark, sf_dir, "pages")
    g, h = node_id("g", "page_id"), F.concat(F.lit("h:"), F.regexp_extract("url", "^https?://([^/]+)", 1))
    nav = pages.select(g.alias("g"), F.explode(links("html")).alias("target"))
    t = F.concat(F.lit("t:"), F.col("target"))
    edges = _edges([(nav, F.col("g"), "nav", t), (nav, t, "listed", F.col("g")), (pages, g, "host", h), (pages, h, "serves", g)])
    return Graph(_nodes(pages.select(g.alias("node")), edges.select(F.col("src").alias("node"))), edges)


def dialog(spark: SparkSession, sf_dir: str) -> Graph:
    turns = load_table(spark, sf_dir, "conversations")
    node = F.concat_ws(":", F.lit("d"), F.col("conv_id").cast("string"), F.col("turn").cast("string"))
    return Graph(_nodes(turns.select(node.alias("node"))), chain_edges(turns, ["conv_id"], ["turn"], node, F.col("role")))


def text_key(text: str | Column) -> Column:
    return F.md5(F.encode(F.col(text) if isinstance(text, str) else text, "UTF-8"))


def corpus(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents, their sources, languages and labels, copies through the least id of each text, and quoted items.

    A text with k copies gives 2 (k - 1) copy edges, between its first document and each other, rather than k squared.
    An item's inner tokens are whole tokens of any text that contains it, whatever its first and last touch there, so quotes
    meet by the longest of those, then by containment; items without them are looked for in every text.
    """
    docs, labels, items = load_table(spark, sf_dir, "documents"), load_table(spark, sf_dir, "labels"), load_table(spark, sf_dir, "benchmark")
    d = node_id("doc", "doc_id")
    first = docs.groupBy(text_key("text").alias("k")).agg(F.min("doc_id").alias("first"), F.count("*").alias("n")).where("n > 1")
    # null texts are copies of each other, as in SQL's windows
    same = docs.select("doc_id", text_key("text").alias("own")).join(first, F.col("own").eqNullSafe(F.col("k"))).where("doc_id <> first")
    split = items.select("item_id", F.col("text").alias("quote"), F.split("text", r"\s").alias("w"))
    inner = F.transform(F.slice("w", 2, F.size("w") - 2), lambda x: F.struct(F.length(x).alias("n"), x.alias("h")))
    keyed = split.where("size(w) >= 3").select("item_id", "quote", F.array_max(inner)["h"].alias("h"))
    # a text meets its items where it is read, so neither texts nor tokens are shuffled
    tokens = docs.select("doc_id", "text", F.explode(F.array_distinct(F.split("text", r"\s"))).alias("h"))
    long = tokens.join(F.broadcast(keyed), "h").where(F.contains("text", "quote")).select("doc_id", "item_id")
    short = docs.select("doc_id", "text").join(F.broadcast(split.where("size(w) < 3").select("item_id", "quote")), F.contains("text", "quote")).select("doc_id", "item_id")
    quotes = long.unionByName(short)
    good = labels.where("quality = 1")
    edges = _edges([
        (docs, d, "from", node_id("src", "source")), (docs, node_id("src", "source"), "holds", d), (docs, d, "in_lang", node_id("lang", "lang")),
        (same, d, "copy", node_id("doc", "first")), (same, node_id("doc", "first"), "copy", d),
        (quotes, d, "quotes", node_id("item", "item_id")), (good, d, "good", d),
        (labels.where("quality = 0"), d, "bad", d), (labels.where("toxic = 1"), d, "toxic", d),
    ])
    return Graph(_nodes(docs.select(d.alias("node")), edges.select(F.col("dst").alias("node")), edges.select(F.col("src").alias("node"))), edges)


def cosine(a: Column, b: Column) -> Column:
    dot = F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)
    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double") * x))
    return dot / (norm(a) * norm(b))


#: Vectors in a block of which each vector's nearest are taken before blocks are merged.
NEAR_BLOCK_ROWS = 1_000
#: How far a matrix product may lie from the sum in order, and rounding from the value, with room to spare.
NEAR_SLACK = 1e-7


def _plain_nearest(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    """(a, la, b, lb, s): for each vector of ``a`` the k nearest of each block of ``b``, by expressions on any vectors."""
    blocks = -(-b.count() // NEAR_BLOCK_ROWS) or 1
    a = a.select(F.col("vec_id").alias("a"), F.col("embedding").alias("x"), F.col("label").alias("la"))
    one = F.struct(F.col("vec_id").alias("b"), F.col("embedding").alias("y"), F.col("label").alias("lb"))
    b = b.groupBy(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("block")).agg(F.collect_list(one).alias("others"))
    score = lambda o: F.round(cosine(F.col("x"), o["y"]), 9)
    # the order of the window below: descending with NaN first and null last
    place = lambda s: F.when(F.isnan(s), -3.0).otherwise(F.coalesce(F.lit(0.0) - s, F.lit(3.0)))
    scored = F.transform(F.filter("others", lambda o: o["b"] != F.col("a")), lambda o: F.struct(o["b"].alias("b"), o["lb"].alias("lb"), score(o).alias("s")))
    ranked = F.sort_array(F.transform(scored, lambda o: F.struct(place(o["s"]).alias("p"), o["b"].alias("b"), o["lb"].alias("lb"), o["s"].alias("s"))))
    return a.crossJoin(b).select("a", "la", F.explode(F.slice(ranked, 1, k)).alias("o")).select("a", "la", "o.b", "o.lb", "o.s")


def _half_up(scores: np.ndarray) -> np.ndarray:
    """Rounded to nine places as Spark rounds, half up in decimals."""
    values, place = np.unique(scores, return_inverse=True)
    unit = Decimal("1e-9")
    return np.array([float(Decimal(repr(float(x))).quantize(unit, ROUND_HALF_UP)) for x in values])[place.ravel()] if len(values) else scores


def _block_nearest(k: int):
    """Of pairs of blocks of regular vectors the k nearest of the second for each of the first: a matrix product leaves
    few candidates, whose scores are then summed in order, as the expressions do."""

    def summed(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return np.cumsum(x * y, axis=1)[:, -1]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                (ids, x), (others, y) = (
                    (lists.field("vec_id").to_numpy(), np.asarray(lists.field("embedding").flatten(), np.float64).reshape(len(lists), -1))
                    for lists in (batch.column(c)[row].values for c in ("own", "others"))
                )
                la, lb = (batch.column(c)[row].values.field("label") for c in ("own", "others"))
                # of equal vectors only the first ids can be among the k nearest of any other
                order = np.lexsort((others, np.unique(y, axis=0, return_inverse=True)[1].ravel()))
                kind = np.unique(y, axis=0, return_inverse=True)[1].ravel()[order]
                most = k + int(np.unique(others, return_counts=True)[1].max())
                kept = order[np.arange(len(order)) - np.searchsorted(kind, kind) < most]
                others, y, lb = others[kept], y[kept], lb.take(pa.array(kept))
                nx, ny = np.sqrt(summed(x, x)), np.sqrt(summed(y, y))
                about = (x / nx[:, None]) @ (y / ny[:, None]).T
                about[ids[:, None] == others[None, :]] = -np.inf
                least = np.partition(about, -k, axis=1)[:, -k] if len(others) > k else np.full(len(ids), -2.0)
                i, j = np.nonzero((about >= least[:, None] - NEAR_SLACK) & (about > -np.inf))
                exact = np.concatenate([np.zeros(0), *(summed(x[p], y[q]) / (nx[p] * ny[q]) for p, q in ((i[n : n + 50_000], j[n : n + 50_000]) for n in range(0, len(i), 50_000)))])
                best = np.lexsort((others[j], -_half_up(exact), i))
                best = best[np.arange(len(best)) - np.searchsorted(i[best], i[best]) < k]
                i, j = i[best], j[best]
                yield pa.RecordBatch.from_arrays([pa.array(ids[i]), la.take(pa.array(i)), pa.array(others[j]), lb.take(pa.array(j)), pa.array(exact[best])], names=["a", "la", "b", "lb", "s"])

    return work


def near(spark: SparkSession, sf_dir: str, k: int = 3) -> Graph:
    """Each vector to its k nearest by cosine (ties by id), ``near_same`` or ``near_other`` by their labels.

    Every vector meets every other: the k nearest of each block of vectors, then the k nearest of those. Blocks of regular
    vectors (finite, none null or zero, of one length) meet as matrices, all others by expressions.
    """
    v, k = load_table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label"), int(k)
    length = v.agg(F.max(F.size("embedding"))).first()[0]
    finite = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < 1e30))
    regular = F.coalesce(F.col("vec_id").isNotNull() & (F.size("embedding") == F.lit(length)) & finite & F.exists("embedding", lambda x: F.abs(x) > 1e-30), F.lit(False))
    own, odd = v.where(regular), v.where(~regular)
    blocks = -(-v.count() // NEAR_BLOCK_ROWS) or 1
    listed = own.groupBy(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("block")).agg(F.collect_list(F.struct("vec_id", "embedding", "label")).alias("own"))
    listed = cut(listed)
    # one row for each pair of blocks, dealt over the tasks by their numbers before they bring their vectors
    pairs = listed.select("block").crossJoin(listed.select(F.col("block").alias("to"))).repartition("block", "to")
    met = pairs.join(listed, "block").join(listed.select(F.col("block").alias("to"), F.col("own").alias("others")), "to")
    label = v.schema["label"].dataType.simpleString()
    key = v.schema["vec_id"].dataType.simpleString()
    some = met.select("own", "others").mapInArrow(_block_nearest(k), f"a {key}, la {label}, b {key}, lb {label}, s double").withColumn("s", F.round("s", 9))
    if not odd.isEmpty():
        some = some.unionByName(_plain_nearest(odd, v, k)).unionByName(_plain_nearest(own, odd, k))
    top = some.withColumn("place", F.row_number().over(W.partitionBy("a").orderBy(F.desc("s"), "b"))).where(f"place <= {k}")
    label = F.when(F.col("la") == F.col("lb"), "near_same").otherwise("near_other")
    return Graph(_nodes(v.select(node_id("v", "vec_id").alias("node"))), _edges([(top, node_id("v", "a"), label, node_id("v", "b"))]))


def toy(spark: SparkSession, triples: Iterable[tuple[str, str, str]], nodes: Iterable[str] = ()) -> Graph:
    triples = list(triples)
    every = dict.fromkeys([*nodes, *(t[0] for t in triples), *(t[2] for t in triples)])
    return Graph(spark.createDataFrame([(n,) for n in every], "node string"), spark.createDataFrame(triples, EDGE_SCHEMA).distinct())


GRAPHS = {"trade": trade, "click": click, "web": web, "dialog": dialog, "corpus": corpus, "near": near}


def load_graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    return GRAPHS[name](spark, sf_dir)


# --- edge lists in and out ------------------------------------------------------------------------------------------


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet", buckets: int = 0, table: str | None = None) -> None:
    """parquet, orc, json, csv (partitioned by label), text (tab-separated triples), or a table bucketed and sorted by src."""
    if buckets:
        edges.write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").option("path", path).saveAsTable(table or "edges")
    elif fmt == "text":
        edges.select(F.concat_ws("\t", *EDGE_COLUMNS).alias("value")).write.mode("overwrite").text(path)
    else:
        edges.write.mode("overwrite").partitionBy("label").format(fmt).save(path)


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    if fmt == "text":
        parts = F.split("value", "\t")
        return spark.read.text(path).select(*[parts[i].alias(c) for i, c in enumerate(EDGE_COLUMNS)])
    return spark.read.format(fmt).schema("src string, dst string, label string").load(path).select(*EDGE_COLUMNS)


def edges_from_json(df: DataFrame, key: Column, column: str) -> DataFrame:
    """One edge per field of a self-describing flat object: object, field name, value node."""
    fields = F.from_json(column, "map<string,string>")
    rows = df.select(key.alias("src"), F.explode(fields).alias("label", "value"))
    return rows.where("value is not null").select("src", "label", F.concat(F.lit("val:"), "value").alias("dst")).distinct()


class NodeStore:
    """A database whose nodes are fetched whole, with all their out-edges, and at most once."""

    def __init__(self, edges: DataFrame):
        self.edges = edges

    def fetch(self, nodes: DataFrame, labels: Iterable[str] | None = None) -> DataFrame:
        """Out-edges of some nodes; ``labels``: only those (partition pruning on a store partitioned by label)."""
        source = self.edges if labels is None else self.edges.where(F.col("label").isin(*labels))
        return source.join(nodes.select(F.col("node").alias("src")), "src", "left_semi").select(*EDGE_COLUMNS)
