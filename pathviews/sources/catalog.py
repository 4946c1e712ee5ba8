"""A folder of stored views with their definitions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class ViewCatalog:
    """Each view is a table under ``path``; its definition and size stand beside it."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def save(self, name: str, regex: str, pairs: DataFrame, states: int) -> None:
        pairs.select("src", "dst").write.mode("overwrite").parquet(f"{self.path}/view={name}")
        stored = self.spark.read.parquet(f"{self.path}/view={name}")
        row = stored.agg(F.count("*").alias("rows")).select(F.lit(regex).alias("regex"), F.lit(states).alias("states"), "rows")
        row.write.mode("overwrite").parquet(f"{self.path}/meta/view={name}")

    def list(self) -> DataFrame:
        return self.spark.read.option("basePath", f"{self.path}/meta").parquet(f"{self.path}/meta").select("view", "regex", "states", "rows")

    def load(self, name: str, temp_view: str | None = None) -> DataFrame:
        found = self.spark.read.parquet(f"{self.path}/view={name}")
        if temp_view:
            found.createOrReplaceTempView(temp_view)
        return found

    def drop(self, name: str) -> None:
        jvm = self.spark.sparkContext._jvm
        for folder in (f"{self.path}/view={name}", f"{self.path}/meta/view={name}"):
            p = jvm.org.apache.hadoop.fs.Path(folder)
            p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
