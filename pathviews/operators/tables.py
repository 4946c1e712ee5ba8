"""Joins, aggregates, windows and set operations over edges, answers and logs."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition

from pathviews.lang.automata import Dfa
from pathviews.operators.reach import as_symbols, step, symbols_of, transitions, _start
from pathviews.sources.graphs import Graph, cosine
from pathviews.sources.shared import shared_dir


def one_step(spark: SparkSession, graph: Graph, d: Dfa, labels: tuple[str, ...]) -> DataFrame:
    return step(_start(graph.nodes), transitions(spark, d), as_symbols(graph.edges, labels, symbols_of(d)))


def targets(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("node")).distinct()


def restrict(df: DataFrame, keys: DataFrame, keep: bool = True) -> DataFrame:
    """Rows whose key columns are among (or not among) ``keys``."""
    return df.join(keys, keys.columns, "left_semi" if keep else "left_anti")


def join_where(a: DataFrame, b: DataFrame, condition: Column, most: int) -> DataFrame:
    """A join on an inequality, allowed only while the smaller side has at most ``most`` rows, which is then broadcast."""
    if a.limit(most + 1).count() <= most:
        return F.broadcast(a).join(b, condition)
    if b.limit(most + 1).count() <= most:
        return a.join(F.broadcast(b), condition)
    raise ValueError(f"both sides have more than {most} rows; give a key to join on")


def split_hits(frontier: DataFrame, ledger: DataFrame) -> DataFrame:
    marked = frontier.join(ledger.select("src").distinct().withColumn("hit", F.lit(True)), "src", "left")
    return marked.groupBy(F.coalesce("hit", F.lit(False)).alias("hit")).agg(F.count("*").alias("rows"))


def as_of(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """For each left row the newest right value at or before its time: one sort per key over the union of both."""
    others = [c for c in left.columns if c not in (by, ts)]
    a = left.select(by, ts, *others, F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("_side"))
    b = right.select(by, ts, *[F.lit(None).cast(left.schema[c].dataType).alias(c) for c in others], value, F.lit(0).alias("_side"))
    w = W.partitionBy(by).orderBy(ts, "_side").rowsBetween(W.unboundedPreceding, W.currentRow)
    return a.unionByName(b).withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_side = 1").drop("_side")


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """How many pairs are in both answers, and in one alone."""
    both = a.withColumn("l", F.lit(1)).join(b.withColumn("r", F.lit(1)), ["src", "dst"], "full")
    return both.agg(F.count_if(F.expr("l = 1 and r = 1")).alias("both"), F.count_if(F.col("r").isNull()).alias("only_left"), F.count_if(F.col("l").isNull()).alias("only_right"))


def label_stats(edges: DataFrame) -> DataFrame:
    return edges.groupBy("label").agg(F.count("*").alias("edges"), F.count_distinct("src").alias("sources"), F.count_distinct("dst").alias("targets"))


def degrees(edges: DataFrame) -> DataFrame:
    return edges.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("degree"))


def degree_quantiles(edges: DataFrame) -> DataFrame:
    return degrees(edges).agg(F.approx_count_distinct("node", 0.02).alias("nodes"), F.percentile_approx("degree", [0.5, 0.9, 0.99]).alias("quantiles"))


def quantiles_within(edges: DataFrame, share: float) -> DataFrame:
    """Whether each approximate measure of ``degree_quantiles`` lies within a share of the exact one (ranks for quantiles)."""
    own = degrees(edges)
    about = degree_quantiles(edges)
    # the rank of a tied value spans its ties, so the quantile fits if its own rank or that of the value below does
    below = lambda q, i: (F.avg((F.col("degree") < F.col("quantiles")[i]).cast("double")) - q <= share) & (F.avg((F.col("degree") <= F.col("quantiles")[i]).cast("double")) >= q - share)
    found = own.crossJoin(F.broadcast(about)).agg(  # one row of measures
        (F.abs(F.count("*") - F.max("nodes")) <= share * F.count("*")).alias("nodes"),
        (below(0.5, 0) & below(0.9, 1) & below(0.99, 2)).alias("quantiles"),
    )
    return found.select(F.explode(F.array(F.struct(F.lit("nodes").alias("measure"), F.col("nodes").alias("within")), F.struct(F.lit("quantiles").alias("measure"), F.col("quantiles").alias("within")))).alias("r")).select("r.*")


def access_report(edges: DataFrame, mode: str) -> DataFrame:
    """Edges by label and kind of source, with subtotals."""
    rows = edges.select("label", F.substring_index("src", ":", 1).alias("kind"))
    if mode == "sets":
        return rows.groupingSets([["label"], ["kind"]], "label", "kind").agg(F.count("*").alias("edges"))
    return getattr(rows, mode)("label", "kind").agg(F.count("*").alias("edges"))


def covered_sources(pairs: DataFrame, bound: DataFrame) -> DataFrame:
    """Sources that reach every one of the bound targets."""
    b = bound.select("dst").distinct()
    met = pairs.distinct().join(b, "dst").groupBy("src").agg(F.count("*").alias("n"))
    return met.crossJoin(b.agg(F.count("*").alias("need"))).where("n = need").select("src")  # one row of need


def out_labels(edges: DataFrame) -> DataFrame:
    return edges.groupBy("src").agg(F.array_join(F.array_sort(F.collect_set("label")), ",").alias("labels"))


def label_pivot(events: DataFrame, by: str, label: str, values: list[str]) -> DataFrame:
    return events.groupBy(by).agg(*[F.count_if(F.col(label) == v).alias(v) for v in values])


def recent_counts(events: DataFrame, seconds: int) -> DataFrame:
    """Events of the same user in the last ``seconds``, the current second included."""
    w = W.partitionBy("user_id").orderBy("s").rangeBetween(-seconds, 0)
    rows = events.select("event_id", "user_id", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000).alias("s"))
    return rows.select("event_id", F.count("*").over(w).alias("recent"))


def fetch_curve(log: DataFrame) -> DataFrame:
    """Cumulative nodes fetched by round."""
    return log.withColumn("so_far", F.sum("fetched").over(W.partitionBy("workload").orderBy("round").rowsBetween(W.unboundedPreceding, 0)))


def hubs(edges: DataFrame, k: int) -> DataFrame:
    return degrees(edges).orderBy(F.desc("degree"), "node").limit(k)


def union_answers(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b).distinct()


def common(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersect(b)


def missing(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.subtract(b)


def neighbours_in_order(vectors: DataFrame) -> DataFrame:
    a = vectors.select("vec_id", F.col("embedding").alias("x"))
    b = vectors.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("y"))
    return a.join(b, "vec_id").select("vec_id", F.round(cosine(F.col("x"), F.col("y")), 6).alias("cosine"))


def dfa_run(labels: Column, d: Dfa) -> Column:
    """The state that a label sequence leads to, or -1, as one expression over an array."""
    moves = F.create_map(*[x for p, a in enumerate(d.arcs) for s, q in a.items() for x in (F.lit(f"{p} {s}"), F.lit(q))])
    return F.aggregate(labels, F.lit(0), lambda p, s: F.coalesce(F.element_at(moves, F.concat_ws(" ", p.cast("string"), s)), F.lit(-1)))


def accepted_chains(turns: DataFrame, d: Dfa) -> DataFrame:
    """Whether each conversation's roles, in order, spell a word of the language."""
    chains = turns.groupBy("conv_id").agg(F.expr("transform(sort_array(collect_list(struct(turn, role))), x -> x.role)").alias("roles"))
    return chains.select("conv_id", dfa_run(F.col("roles"), d).isin(*sorted(d.finals)).alias("accepted"))


class NodeSource(DataSource):
    """Edges of a store of Parquet files in a folder for each label (option ``path``), read file by file in the tasks; a
    filter on the label is taken by the source and prunes the files it reads."""

    @classmethod
    def name(cls) -> str:
        return "pathviews_nodes"

    def schema(self) -> str:
        return "src string, label string, dst string"

    def reader(self, schema) -> DataSourceReader:
        return NodeReader(self.options["path"])


class NodeReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path
        self.labels: set[str] | None = None

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("label",):
                self.labels = {f.value}
            else:
                yield f

    def partitions(self):
        from pyarrow import dataset, fs, schema, string

        store, path = fs.FileSystem.from_uri(self.path)
        files = dataset.dataset(path, filesystem=store, format="parquet", partitioning=dataset.partitioning(schema([("label", string())]), flavor="hive"))
        found = [(dataset.get_partition_keys(f.partition_expression)["label"], f.path) for f in files.get_fragments()]
        return [InputPartition(x) for x in sorted(found) if self.labels is None or x[0] in self.labels] or [InputPartition(None)]

    def read(self, partition):
        if partition.value is None:
            return
        import pyarrow as pa
        from pyarrow import fs, parquet

        label, file = partition.value
        store, _ = fs.FileSystem.from_uri(self.path)
        with store.open_input_file(file) as f:
            for batch in parquet.ParquetFile(f).iter_batches(columns=["src", "dst"]):
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([label] * batch.num_rows, pa.string()), batch.column(1)], names=["src", "label", "dst"])


def fetched_by_source(spark: SparkSession, edges: DataFrame) -> DataFrame:
    """Edges written by label in the shared folder and read through the source; of any number."""
    path = f"{shared_dir(spark)}/nodes-{uuid.uuid4().hex}"
    edges.select("src", "label", "dst").write.partitionBy("label").parquet(path)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(NodeSource)
    return spark.read.format("pathviews_nodes").option("path", path).load()
