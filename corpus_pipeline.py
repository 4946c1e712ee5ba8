"""A corpus pipeline: language, line dedup, near-duplicate documents, source mixing, packing.

Each stage takes (spark, docs, sf_dir) and works on everything its predecessor kept; all but the last return the columns
of ``documents``. ``run`` applies them in turn, each written as a table in the shared folder and read again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.llm.common import written
from pathviews.llm.langid import known_language
from pathviews.llm.line_dedup import drop_fuzzy_lines, removed_name
from pathviews.llm.mixing import mixed_documents
from pathviews.llm.packing import pack
from pathviews.llm.simhash import keep_one


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is recognised; null, letterless and unrecognisable texts go."""
    return known_language(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that occur before go; a document left without any text goes too. n_chars follows the text."""
    short = drop_fuzzy_lines(docs)
    changed = F.size(removed_name(docs.columns)) > 0
    kept = short.where((F.trim("text") != "") | F.col("text").isNull() | ~changed)
    return kept.select(*[F.when(changed, F.length("text").cast("long")).otherwise(F.col(c)).alias(c) if c == "n_chars" else F.col(c) for c in docs.columns])


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays: that with the smallest id."""
    return keep_one(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as their source's weight says, at least once each."""
    return mixed_documents(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces with their sequence and offset."""
    from pathviews import _tokenizer_assets

    return pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("language", language), ("lines", lines), ("near_copies", near_copies), ("mixing", mixing), ("packing", packing)]

#: The stages use models, 64-bit hashes and a tokenizer that DuckDB lacks; the pipeline is tested by brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = written(docs)
    return docs
