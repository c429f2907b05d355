"""A training corpus from raw documents: judge, deduplicate, decontaminate, mix and shard.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes
each result as Parquet to the shared folder and reads it back for the next.
All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ripplerank.llm import jaccard, mixing, pu, sharding, winnow
from ripplerank.llm.scratch import cut


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier learnt from trusted positives accepts."""
    model = pu.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return pu.scored(docs, model, "_quality").filter(F.col("_quality") >= pu.THRESHOLD).drop("_quality")


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies: that of the least id."""
    return jaccard.kept(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of a benchmark item."""
    out = winnow.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), name="_hit")
    return out.filter(F.size("_hit.spans") == 0).drop("_hit")


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources reads them."""
    return mixing.mixed(docs)


def shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The shard and slot of every row."""
    return sharding.law_rows(docs)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("mixture", mixture), ("shards", shards)]

#: The classifier and the random keys have no SQL form; tests/llm compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = cut(stage(spark, docs, sf_dir), f"corpus-{name}")
    return docs
