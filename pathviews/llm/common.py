"""Helpers shared by the training-data operators: shared-folder cuts, connected components, Arrow text batches."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

#: Bytes of text that one numpy pass works on; a longer text is one pass of its own.
PASS_BYTES = 1 << 21


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where none is named and all runs on this machine
    (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        named = tempfile.mkdtemp(prefix="pathviews-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def written(df: DataFrame) -> DataFrame:
    """The rows of ``df``, written once as a compressed table in the shared folder and read back.

    Cuts the lineage, survives the loss of any executor, and lets later steps read single columns.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/table-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    # finished shuffles go when the driver's heap is collected, which small jobs alone rarely bring about
    # and what the last job still holds only at the second time
    for _ in range(2):
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.1)
    return spark.read.schema(df.schema).parquet(path)


#: Rows in one Arrow batch: a Python worker and its executor hold a few batches of texts at a time.
BATCH_ROWS = 1000


def extended(df: DataFrame, fields: str) -> StructType:
    """The schema of ``df`` with more fields, given as DDL, for a Python operator over it, whose batches it bounds."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    return StructType([*df.schema.fields, *StructType.fromDDL(fields).fields])


_MEMORY: dict[str, object] = {}


def remembered(name: str, make: Callable[[], object] | None = None) -> object:
    """A worker's memory for one operator, kept from task to task; that of any other operator is dropped first.

    Workers outlive stages, so each Python operator calls this as it starts, those without a memory with no ``make``.
    """
    for other in [k for k in _MEMORY if k != name]:
        del _MEMORY[other]
    if make is None:
        return None
    if name not in _MEMORY:
        _MEMORY[name] = make()
    return _MEMORY[name]


def documents(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select(*columns)


def free_name(name: str, taken: list[str]) -> str:
    """``name``, with underscores in front as long as a table has a column of that name (in any case)."""
    low = {c.lower() for c in taken}
    while name.lower() in low:
        name = "_" + name
    return name


def tiled(met: DataFrame, group: str, member: str, rows: int, keep: int = 0) -> DataFrame:
    """Rows (group, member, n: the group's size) dealt so that every two members of a group meet in a bounded group.

    A group up to ``rows`` stays as it is. A larger one is cut into tiles by a hash of the member, and each pair of tiles
    is a group of its own: a member comes once for each tile, and no task holds more than two tiles. ``keep``: low bits of
    the group that its tiles share.
    """
    tiles = F.ceil(F.col("n") / rows).cast("int")
    tile = F.pmod(F.xxhash64(F.lit(29), member), tiles)
    hot = met.where(F.col("n") > rows).withColumn("tile", tile).withColumn("other", F.explode(F.sequence(F.lit(0), tiles - 1)))
    own = F.xxhash64(group, F.least("tile", "other"), F.greatest("tile", "other"))
    hot = hot.withColumn(group, own.bitwiseAND(~keep).bitwiseOR(F.col(group).bitwiseAND(keep))).select(group, member)
    return met.where(F.col("n") <= rows).select(group, member).unionByName(hot)


def components(links: DataFrame, a: str, b: str) -> DataFrame:
    """Connected components of an undirected link table: one row (node, component) for each node with a link.

    ``component`` is the smallest node reachable. Alternates two star contractions, each a minimum by node (combined
    before the shuffle) and a join back that adaptive execution may split; no neighbourhood is ever collected. Self
    links and nulls are ignored; an empty table gives an empty result.
    """
    edges = written(
        links.where(F.col(a) != F.col(b))
        .select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v"))
        .distinct()
    )
    seen = None
    while True:
        state = edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
        if tuple(state) == seen or state[0] == 0:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(
                edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
            )
        seen = tuple(state)
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = written(both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct())
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = written(small.unionByName(least.withColumnRenamed("m", "v")).distinct())


def byte_passes(column: pa.ChunkedArray | pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) for runs of rows of a string column of about PASS_BYTES; null reads as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    if not len(column):
        return
    bounds = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8)
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None else np.zeros(0, np.uint8)
    row = 0
    while row < len(column):
        end = max(row + 1, int(np.searchsorted(bounds, bounds[row] + PASS_BYTES, "right")) - 1)
        end = min(end, len(column))
        yield row, end, data[bounds[row] : bounds[end]], bounds[row : end + 1] - bounds[row]
        row = end


_MIX = np.random.default_rng(20_240_117).integers(1, 2**63, 256, dtype=np.int64).astype(np.uint64) | np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)


def powers(n: int, base: int = int(_BASE)) -> np.ndarray:
    """base ** 0 .. base ** (n - 1), modulo 2 ** 64."""
    out = np.empty(max(n, 1), np.uint64)
    out[0] = 1
    done = 1
    step = base % 2**64
    while done < n:
        take = min(done, n - done)
        np.multiply(out[:take], np.uint64(pow(step, done, 2**64)), out=out[done : done + take])
        done += take
    return out[:n]


_INVERSE = pow(int(_BASE), -1, 2**64)
_POWERS: dict[str, np.ndarray] = {"up": powers(1), "down": powers(1)}


def _grown(kind: str, n: int) -> np.ndarray:
    if len(_POWERS[kind]) < n:
        _POWERS[kind] = powers(1 << (n - 1).bit_length(), int(_BASE) if kind == "up" else _INVERSE)
    return _POWERS[kind][:n]


def prefix_sums(data: np.ndarray) -> np.ndarray:
    """Running polynomial hash of bytes: entry i covers data[:i]."""
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_MIX[data] * _grown("up", len(data)), out=out[1:])
    return out


def span_hashes(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of data[start:end], equal for equal contents wherever they stand."""
    down = _grown("down", len(sums))
    return mixed((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64))


def gram_hashes(sums: np.ndarray, gram: int) -> np.ndarray:
    """The hash of every run of ``gram`` bytes."""
    n = len(sums) - gram
    return mixed((sums[gram:] - sums[:n]) * _grown("down", n))


def mixed(x: np.ndarray) -> np.ndarray:
    """A finalizer: every bit of the result depends on every bit of x."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


#: For each byte, its eight bits as the eight bytes of a word.
_LANES = np.unpackbits(np.arange(256, dtype=np.uint8).reshape(-1, 1), axis=1, bitorder="little").view(np.uint64).ravel()
_LANE_ROWS = 255


def bit_counts(values: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """How often each of the 64 bits is set in each run of values; runs begin at ``starts`` and none is empty.

    Eight counters share a word while a stretch has at most 255 values; longer runs are counted in stretches.
    """
    ends = np.append(starts[1:], len(values))
    parts = -(-(ends - starts) // _LANE_ROWS)
    first = np.concatenate(([0], np.cumsum(parts)[:-1]))
    cuts = np.repeat(starts - first * _LANE_ROWS, parts) + np.arange(parts.sum()) * _LANE_ROWS
    lanes = np.add.reduceat(_LANES[np.ascontiguousarray(values).view(np.uint8).reshape(-1, 8)], cuts, axis=0)
    counts = lanes.view(np.uint8).reshape(-1, 64)
    return np.add.reduceat(counts, first, axis=0, dtype=np.int32) if len(first) < len(cuts) else counts.astype(np.int32)


def signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.astype(np.uint64, copy=False).view(np.int64))
