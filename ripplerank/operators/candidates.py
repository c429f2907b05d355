"""Accepting and rejecting nodes by order statistics of their bounds."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def update_candidates(cands: DataFrame, k: int) -> DataFrame:
    """cands with ``status`` IN, OPEN or OUT.

    ``cands``: source, target, lower, upper, mult and n_in (nodes accepted
    before); a row stands for ``mult`` nodes alike. With K = k - n_in places
    left, a node is in if its lower bound is above the (K+1)-th largest upper
    bound of the open nodes, and out if its upper bound is below the K-th
    largest lower bound. That is the pairwise count of nodes wholly below or
    above, with ties left open.
    """
    left = F.lit(k) - F.col("n_in")

    def bar(name: str, more: int) -> DataFrame:
        # Each task passes on its k + 1 largest rows of a source only; what meets in one place is that few.
        first = cands.select("source", "target", name, "mult", "n_in").withColumn("_r", F.row_number().over(Window.partitionBy("source").orderBy(F.desc(name), "target"))).filter(F.col("_r") <= k + 1)
        upto = F.sum("mult").over(Window.partitionBy("source").orderBy("_r").rowsBetween(Window.unboundedPreceding, 0))
        return first.withColumn("_c", upto).groupBy(F.col("source").alias(f"_s_{name}")).agg(F.max(F.when(F.col("_c") >= left + more, F.col(name))).alias(f"_bar_{name}"))

    size = cands.groupBy(F.col("source").alias("_s")).agg(F.sum("mult").alias("_all"))
    bars = size.join(bar("upper", 1), F.col("_s") == F.col("_s_upper")).join(bar("lower", 0), F.col("_s") == F.col("_s_lower"))
    marked = cands.join(bars, F.col("source") == F.col("_s"))
    inside = (left > 0) & ((F.col("_all") <= left) | (F.col("lower") > F.col("_bar_upper")))
    outside = (left <= 0) | (F.coalesce(F.col("upper") < F.col("_bar_lower"), F.lit(False)) & (F.col("_all") > left))
    status = F.when(inside, "IN").when(outside, "OUT").otherwise("OPEN")
    return marked.withColumn("status", status).drop("_s", "_s_upper", "_s_lower", "_all", "_bar_upper", "_bar_lower")


def update_by_counting(cands: DataFrame, k: int) -> DataFrame:
    """The same by counting all pairs; for small tables and tests."""
    a, b = cands.alias("a"), cands.alias("b")
    pairs = a.join(b, F.col("a.source") == F.col("b.source")).groupBy("a.source", "a.target").agg(
        F.sum(F.when(F.col("b.upper") < F.col("a.lower"), F.col("b.mult")).otherwise(0)).alias("below"),
        F.sum(F.when(F.col("b.lower") > F.col("a.upper"), F.col("b.mult")).otherwise(0)).alias("above"),
        F.sum("b.mult").alias("size"), F.max("a.n_in").alias("n_in"),
    )
    left = F.lit(k) - F.col("n_in")
    status = F.when((left > 0) & (F.col("below") >= F.col("size") - left), "IN").when((left <= 0) | (F.col("above") >= left), "OUT").otherwise("OPEN")
    return pairs.select("source", "target", status.alias("status"))
