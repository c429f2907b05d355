"""Forward push and walks from what is left, with fresh or stored walks."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.exact import ranked
from ..operators.push import forward_push
from ..operators.walks import numbered, walk
from ..plans.state import cut
from ..sources.graphs import Graph


def walks_needed(eps: float, delta: float, p_fail: float) -> float:
    """Walks per unit of residue for relative error eps above delta."""
    return (2 * eps / 3 + 2) * math.log(2 / p_fail) / (eps * eps * delta)


def settings(graph: Graph, eps: float = 0.5, delta: float | None = None, p_fail: float | None = None) -> tuple[float, float]:
    w = walks_needed(eps, delta or 1 / graph.n, p_fail or 1 / graph.n)
    return w, 1 / math.sqrt(graph.m * w)


def build_walk_index(graph: Graph, alpha: float = 0.2, eps: float = 0.5, delta: float | None = None, p_fail: float | None = None, seed: int = 7) -> DataFrame:
    """(node, no, endpoint): as many stored walks of each node as any query can ask for."""
    w, r_max = settings(graph, eps, delta, p_fail)
    counts = graph.nodes.select(F.col("node").alias("source"), F.ceil(F.col("out_deg") * r_max * w).alias("n_walks"))
    starts = numbered(counts, "source").select("source", "walk_id", F.col("source").alias("node"))
    ends = walk(graph, starts, alpha, "endpoint", seed)
    return cut(ends.select(F.col("source").alias("node"), F.col("walk_id").alias("no"), F.col("node").alias("endpoint")), "walk-index")


def push_walk(graph: Graph, sources: DataFrame, alpha: float = 0.2, eps: float = 0.5, delta: float | None = None, p_fail: float | None = None, seed: int = 7, index: DataFrame | None = None, log: list | None = None) -> DataFrame:
    """(source, node, score)."""
    w, r_max = settings(graph, eps, delta, p_fail)
    forward = forward_push(graph, sources, alpha, r_max, log=log)
    left = forward.filter("residue > 0").select("source", "node", "residue", F.ceil(F.col("residue") * w).alias("n_walks"))
    if index is None:
        starts = numbered(left, "source", "node", "residue", first="i").select("source", F.xxhash64("node", "i").alias("walk_id"), "node", (F.col("residue") / F.col("n_walks")).alias("worth"))
        ends = walk(graph, starts, alpha, "endpoint", seed, log=log).select("source", "node", "worth")
    else:
        ends = left.join(index, "node").filter("no < n_walks").select("source", F.col("endpoint").alias("node"), (F.col("residue") / F.col("n_walks")).alias("worth"))
    banked = forward.filter("reserve > 0").select("source", "node", F.col("reserve").alias("worth"))
    return banked.unionByName(ends).groupBy("source", "node").agg(F.sum("worth").alias("score"))


def push_walk_topk(graph: Graph, sources: DataFrame, k: int, alpha: float = 0.2, eps: float = 0.5, seed: int = 7) -> DataFrame:
    """Top k with the score floor halved from 1/k until the k-th estimate clears it."""
    delta = 1.0 / k
    while True:
        got = cut(ranked(push_walk(graph, sources, alpha, eps, delta, 1 / graph.n, seed), k), "push-walk")
        worst = got.groupBy("source").agg(F.count("*").alias("c"), F.min("score").alias("s")).agg(F.min(F.when(F.col("c") >= min(k, graph.n), F.col("s")).otherwise(0.0))).first()[0]
        if worst >= (1 + eps) * delta or delta <= 1 / graph.n:
            return got.select("source", "rank", "node", "score")
        delta = max(delta / 2, 1 / graph.n)


def tighten_until_exact(method, truth: DataFrame, k: int, eps: float = 0.5, most: int = 5) -> list[dict]:
    """Runs ``method(eps)`` with ever smaller eps until its precision is one: what exactness costs it."""
    from ..operators.metrics import precision_at_k, timed

    out = []
    for _ in range(most):
        box: dict = {}

        def run(e=eps, box=box):
            box["r"] = cut(method(e), "tighten")
            return box["r"]

        sec = timed(run)
        p = precision_at_k(box["r"], truth, [k]).first()["precision"]
        out.append({"eps": eps, "precision": p, "seconds": sec})
        if p >= 1:
            break
        eps /= 2
    return out
