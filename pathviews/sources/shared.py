"""Tables in the folder that driver and executors share, by which loops cut their lineage."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession


#: Bytes that opening a file counts as when files are dealt over tasks.
OPEN_COST = 1 << 18
#: Seconds between two collections of the driver's garbage.
COLLECT_S = 5.0
_collected = [time.monotonic()]


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; a temporary one only where none is named and all runs on this machine (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        named = tempfile.mkdtemp(prefix="pathviews-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def collected(spark: SparkSession) -> None:
    """Lets finished shuffles go from disk and from the driver, which happens only when its heap is collected; what the last
    job still holds goes the second time. Done every ``COLLECT_S`` seconds at most."""
    if time.monotonic() - _collected[0] >= COLLECT_S:
        for _ in range(2):
            gc.collect()
            spark._jvm.System.gc()
            time.sleep(0.1)
        _collected[0] = time.monotonic()


def _written(df: DataFrame) -> tuple[DataFrame, str]:
    path = f"{shared_dir(df.sparkSession)}/step-{uuid.uuid4().hex}"
    df.write.parquet(path)
    collected(df.sparkSession)
    # encoded columns make millions of rows few bytes: files are not put together into one task for being small
    df.sparkSession.conf.set("spark.sql.files.openCostInBytes", OPEN_COST)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def cut(df: DataFrame) -> DataFrame:
    """The rows, written once and read back, so a lost executor costs no earlier step."""
    return _written(df)[0]


def dropped(spark: SparkSession, path: str) -> None:
    """Deletes a folder that ``cut`` or ``Grown`` made."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


class Grown:
    """A table that a loop adds rows to, kept as few written parts.

    Beyond ``most`` parts they are merged into one and the old ones deleted, so that each row is rewritten about
    log(parts) / log(most) times and no reader ever sees more than ``most`` folders.
    """

    def __init__(self, first: DataFrame, most: int = 8, base: DataFrame | None = None):
        """``base``: more rows, written already, which are read where they are and neither merged nor deleted."""
        self.spark, self.most, self.base = first.sparkSession, most, base
        self.parts: list[tuple[DataFrame, str]] = []
        self.add(first)

    def add(self, rows: DataFrame) -> DataFrame:
        """Writes more rows and gives them back as a table."""
        part = _written(rows)
        self.parts.append(part)
        if len(self.parts) <= self.most:
            return part[0]
        old = self.parts[:-1]  # the newest is still read as a frontier
        self.parts = [_written(self._joined(old)), part]
        for _, path in old:
            dropped(self.spark, path)
        return part[0]

    def _joined(self, parts: list[tuple[DataFrame, str]]) -> DataFrame:
        out = parts[0][0]
        for df, _ in parts[1:]:
            out = out.unionByName(df)
        return out

    def rows(self) -> DataFrame:
        own = self._joined(self.parts)
        return own if self.base is None else self.base.unionByName(own)
