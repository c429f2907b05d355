"""Estimates that join forward residues, reverse residues and walks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def walk_moments(walks: DataFrame, reverse: DataFrame | None) -> DataFrame:
    """(source, target, s1, s2): sums over walks of a walk's score and of its square.

    A walk scores the sum, over its rows, of weight times the reverse residue
    of the node for the target; without a reverse state every node is its own
    target. Walks without a joined row count as zeros: divide by all walks.
    """
    if reverse is None:
        scored = walks.select("source", "walk_id", F.col("node").alias("target"), F.col("weight").alias("x"))
    else:
        lists = reverse.filter("residue > 0").select("source", "node", "target", "residue")
        scored = walks.join(lists, ["source", "node"]).select("source", "walk_id", "target", (F.col("weight") * F.col("residue")).alias("x"))
    per = scored.groupBy("source", "walk_id", "target").agg(F.sum("x").alias("x"))
    return per.groupBy("source", "target").agg(F.sum("x").alias("s1"), F.sum(F.col("x") * F.col("x")).alias("s2"))


def base(forward: DataFrame, reverse: DataFrame | None) -> DataFrame:
    """(source, target, base, r_top): what the pushes alone settle, and the largest reverse residue."""
    banked = forward.filter("reserve > 0").select("source", F.col("node").alias("target"), F.col("reserve").alias("base"))
    if reverse is None:
        return banked.withColumn("r_top", F.lit(1.0))
    met = forward.filter("residue > 0").select("source", "node", F.col("residue").alias("rf")).join(reverse.filter("reserve > 0").select("source", "node", "target", F.col("reserve").alias("rb")), ["source", "node"])
    met = met.groupBy("source", "target").agg(F.sum(F.col("rf") * F.col("rb")).alias("base"))
    top = reverse.groupBy("source", "target").agg(F.max("residue").alias("r_top"))
    both = banked.join(top.select("source", "target"), ["source", "target"], "left_semi").unionByName(met).groupBy("source", "target").agg(F.sum("base").alias("base"))
    return top.join(both, ["source", "target"], "left").select("source", "target", F.coalesce("base", F.lit(0.0)).alias("base"), "r_top")


def r_sums(forward: DataFrame) -> DataFrame:
    return forward.groupBy("source").agg(F.sum("residue").alias("r_sum"))


def combine(forward: DataFrame, reverse: DataFrame | None, moments: DataFrame, counts: DataFrame) -> DataFrame:
    """(source, target, base, mean, s2, est, r_top, r_sum, n_walks): base + r_sum * mean of the walks.

    ``counts`` is (source, n_walks).
    """
    parts = base(forward, reverse)
    how = "full" if reverse is None else "left"
    joined = parts.join(moments, ["source", "target"], how).join(r_sums(forward), "source").join(counts, "source")
    mean = F.coalesce("s1", F.lit(0.0)) / F.col("n_walks")
    return joined.select(
        "source", "target", F.coalesce("base", F.lit(0.0)).alias("base"), mean.alias("mean"), (F.coalesce("s2", F.lit(0.0)) / F.col("n_walks")).alias("s2"),
        (F.coalesce("base", F.lit(0.0)) + F.col("r_sum") * mean).alias("est"), F.coalesce("r_top", F.lit(1.0)).alias("r_top"), "r_sum", "n_walks",
    )
