"""Accuracy and cost measures of answers.

``truth`` is (source, node, score) or has rank besides; ``result`` is
(source, rank, node, score).
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .exact import ranked


def with_rank(truth: DataFrame) -> DataFrame:
    return truth if "rank" in truth.columns else ranked(truth)


def _grid(df: DataFrame, ks: list[int]) -> DataFrame:
    return df.withColumn("k", F.explode(F.array(*[F.lit(int(k)) for k in ks])))


def precision_at_k(result: DataFrame, truth: DataFrame, ks: list[int]) -> DataFrame:
    """(k, precision): share of the true first k among the returned first k, averaged over sources."""
    t = with_rank(truth).filter(F.col("rank") <= max(ks)).select("source", "node", F.col("rank").alias("true_rank"))
    hit = _grid(result.filter(F.col("rank") <= max(ks)).select("source", "node", "rank").join(t, ["source", "node"]), ks).filter("rank <= k and true_rank <= k")
    per = hit.groupBy("source", "k").agg((F.count("*") / F.first("k")).alias("p"))
    every = _grid(result.select("source").distinct(), ks)
    return every.join(per, ["source", "k"], "left").groupBy("k").agg(F.avg(F.coalesce("p", F.lit(0.0))).alias("precision"))


def ndcg_at_k(result: DataFrame, truth: DataFrame, ks: list[int]) -> DataFrame:
    """(k, ndcg): discounted gains 2^score - 1 of the returned order over those of the true order."""
    t = with_rank(truth)
    gain = (F.pow(F.lit(2.0), F.col("s")) - 1) / F.log2(F.col("rank") + 1.0)
    got = result.select("source", "rank", "node").join(t.select("source", "node", F.col("score").alias("s")), ["source", "node"], "left").withColumn("s", F.coalesce("s", F.lit(0.0)))
    a = _grid(got.filter(F.col("rank") <= max(ks)), ks).filter("rank <= k").groupBy("source", "k").agg(F.sum(gain).alias("dcg"))
    ideal = t.filter(F.col("rank") <= max(ks)).select("source", "rank", F.col("score").alias("s"))
    b = _grid(ideal, ks).filter("rank <= k").groupBy("source", "k").agg(F.sum(gain).alias("best"))
    return b.join(a, ["source", "k"], "left").groupBy("k").agg(F.avg(F.coalesce("dcg", F.lit(0.0)) / F.col("best")).alias("ndcg"))


def abs_error_by_rank(est: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(rank, error): mean over sources of |estimate - score| at each true rank."""
    t = with_rank(truth).filter(F.col("rank") <= k).select("source", "node", "rank", F.col("score").alias("s"))
    return t.join(est.select("source", "node", F.col("score").alias("e")), ["source", "node"], "left").groupBy("rank").agg(F.avg(F.abs(F.coalesce("e", F.lit(0.0)) - F.col("s"))).alias("error"))


def rank_ratio(result: DataFrame, truth: DataFrame) -> DataFrame:
    """(source, ratio): least ratio of the i-th returned node's score to the i-th score."""
    t = with_rank(truth)
    got = result.select("source", "rank", "node").join(t.select("source", "node", F.col("score").alias("s")), ["source", "node"], "left")
    return got.join(t.select("source", "rank", F.col("score").alias("best")), ["source", "rank"]).groupBy("source").agg(F.min(F.coalesce("s", F.lit(0.0)) / F.col("best")).alias("ratio"))


def score_gap(truth: DataFrame, k: int, rho: float = 1.0) -> DataFrame:
    """(source, gap): score at rank ceil(rho k) less score at rank k + 1."""
    at = -int(-rho * k // 1)
    t = with_rank(truth)
    return t.groupBy("source").agg((F.max(F.when(F.col("rank") == at, F.col("score"))) - F.coalesce(F.max(F.when(F.col("rank") == k + 1, F.col("score"))), F.lit(0.0))).alias("gap"))


def power_law_band(truth: DataFrame, k: int, factor: float = 4.0) -> DataFrame:
    """(source, band): nodes whose score is within a factor of the k-th."""
    t = with_rank(truth)
    at = t.filter(F.col("rank") == k).select("source", F.col("score").alias("at"))
    return t.join(at, "source").filter((F.col("score") <= factor * F.col("at")) & (F.col("score") >= F.col("at") / factor)).groupBy("source").agg(F.count("*").alias("band"))


def coverage(bounds: DataFrame, truth: DataFrame) -> DataFrame:
    """(covered, total) of rows (source, node, lower, upper) whose interval holds the score."""
    joined = bounds.join(truth.select("source", "node", F.col("score").alias("s")), ["source", "node"], "left").withColumn("s", F.coalesce("s", F.lit(0.0)))
    return joined.agg(F.sum(((F.col("lower") <= F.col("s") + 1e-9) & (F.col("s") <= F.col("upper") + 1e-9)).cast("long")).alias("covered"), F.count("*").alias("total"))


def overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """(source, jaccard) of two answers."""
    x, y = a.select("source", "node", F.lit(1).alias("x")), b.select("source", "node", F.lit(1).alias("y"))
    return x.join(y, ["source", "node"], "full").groupBy("source").agg((F.sum(F.coalesce("x", F.lit(0)) * F.coalesce("y", F.lit(0))) / F.count("*")).alias("jaccard"))


def walk_variance(walks: DataFrame, n_walks: int) -> DataFrame:
    """(source, target, mean, var) of one walk's score."""
    from .estimate import walk_moments

    mo = walk_moments(walks, None)
    return mo.select("source", "target", (F.col("s1") / n_walks).alias("mean"), (F.col("s2") / n_walks - F.pow(F.col("s1") / n_walks, 2)).alias("var"))


def timed(run: Callable[[], DataFrame]) -> float:
    """Seconds to compute all rows."""
    t = time.time()
    run().write.format("noop").mode("overwrite").save()
    return time.time() - t


def consecutive_gaps(truth: DataFrame) -> DataFrame:
    order = Window.partitionBy("source").orderBy("rank")
    return with_rank(truth).withColumn("gap", F.col("score") - F.lead("score").over(order))
