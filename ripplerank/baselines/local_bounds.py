"""Exact top k by growing a visited set with lower and upper bounds; undirected graphs only.

On an undirected graph the score of t is, up to a factor of the source,
deg(t) h(t), where h(source) = 1 and elsewhere h is (1 - alpha) times the
mean of h over the neighbours. h has no local maximum away from the source,
so nodes outside the visited set are bounded by its border.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.exact import ranked
from ..operators.local import PASSED, Lists, runs
from ..operators.parts import on_lists
from ..plans.state import cut
from ..sources.graphs import Graph


def _relax(graph: Graph, visited: DataFrame, alpha: float, rounds: int) -> DataFrame:
    """(source, node, deg, low, high) after sweeps in which what lies outside is 0 or the border's largest high."""
    state = visited
    for i in range(rounds):
        inside = state.select(F.col("source").alias("s_"), F.col("node").alias("v"), "low", "high")
        got = state.select("source", "node", "deg", "top").join(graph.out.select("src", "dst"), F.col("node") == F.col("src")).join(inside, (F.col("dst") == F.col("v")) & (F.col("source") == F.col("s_")), "left")
        new = got.groupBy("source", "node").agg(F.max("deg").alias("deg"), F.max("top").alias("top"), F.sum(F.coalesce("low", F.lit(0.0))).alias("l"), F.sum(F.coalesce("high", "top")).alias("h"))
        own = F.col("node") == F.col("source")
        state = new.select("source", "node", "deg", "top", F.when(own, 1.0).otherwise((1 - alpha) * F.col("l") / F.col("deg")).alias("low"), F.when(own, 1.0).otherwise((1 - alpha) * F.col("h") / F.col("deg")).alias("high"))
        if i % 4 == 3:
            state = cut(state, "bounds")
    return state


def local_bounds(graph: Graph, sources: DataFrame, k: int, alpha: float = 0.2, tau: float = 1e-5, u: float = 1e-5, most_rounds: int = 60, sweeps: int = 12) -> DataFrame:
    """(source, rank, node, score, low, high, certified); scores are deg * h, proportional to the exact ones.

    The visited set grows while what lies outside could be among the first k;
    then sweeps go on until the k-th lower bound is above all other upper
    bounds, but for ``u`` of the k-th (nodes that near count as equal), or the
    bounds are within ``tau`` of each other. A source is certified in the first
    case, not in the second or when rounds run out.
    """
    if graph.directed:
        raise ValueError("local bounds need an undirected graph")
    return _on_lists(graph, sources, k, alpha, tau, u, most_rounds, sweeps, lambda left: _by_joins(graph, left, k, alpha, tau, u, most_rounds, sweeps))


def _by_joins(graph: Graph, sources: DataFrame, k: int, alpha: float, tau: float, u: float, most_rounds: int, sweeps: int) -> DataFrame:
    top_deg = graph.nodes.agg(F.max("out_deg")).first()[0]
    deg = graph.nodes.select(F.col("node").alias("n_"), F.col("out_deg").alias("deg"))
    seen = sources.select("source", F.col("source").alias("node")).join(deg, F.col("node") == F.col("n_")).select("source", "node", "deg", F.lit(1.0).alias("low"), F.lit(1.0).alias("high"), F.lit(1.0).alias("top"))
    grow, apart = True, None
    for _ in range(most_rounds):
        if grow:
            grown = seen.select("source", "node").join(graph.out.select("src", "dst", "dst_deg"), F.col("node") == F.col("src")).select("source", F.col("dst").alias("node"), F.col("dst_deg").alias("deg")).distinct()
            fresh = grown.join(seen, ["source", "node"], "left_anti").join(seen.groupBy("source").agg(F.max("top").alias("top")), "source")
            seen = cut(seen.unionByName(fresh.select("source", "node", "deg", F.lit(0.0).alias("low"), F.col("top").alias("high"), "top")), "visited")
        seen = _relax(graph, seen, alpha, sweeps)
        # The border: visited nodes with a neighbour outside. What lies beyond is at most (1 - alpha) of its largest.
        inner = seen.select(F.col("source").alias("s_"), F.col("node").alias("v"))
        out = seen.select("source", "node", "high").join(graph.out.select("src", "dst"), F.col("node") == F.col("src")).join(inner, (F.col("source") == F.col("s_")) & (F.col("dst") == F.col("v")), "left_anti")
        border = out.groupBy("source").agg(((1 - alpha) * F.max("high")).alias("b"))
        seen = cut(seen.join(border, "source", "left").withColumn("top", F.coalesce("b", F.lit(0.0))).drop("b"), "visited")
        low, high = F.col("deg") * F.col("low"), F.col("deg") * F.col("high")
        cand = ranked(seen.withColumn("score", low))
        kth = cand.filter(F.col("rank") == k).select("source", low.alias("kth"))
        rival = cand.filter(F.col("rank") > k).groupBy("source").agg(F.max(high).alias("rival"))
        wide = seen.groupBy("source").agg(F.max("top").alias("top"), F.max(F.col("high") - F.col("low")).alias("wide"), F.count("*").alias("size"))
        left = sources.join(kth, "source", "left").join(rival, "source", "left").join(wide, "source")
        bar, outside = F.coalesce(F.col("kth"), F.lit(0.0)) * (1 + u), F.col("top") * top_deg
        apart = cut(left.select("source", ((bar >= F.coalesce("rival", F.lit(0.0))) & (bar >= outside)).alias("certified"), (bar < outside).alias("short"), "wide"), "apart")
        state = apart.agg(F.min("certified"), F.max("short"), F.max("wide")).first()
        if state[0] or (not state[1] and state[2] < tau * 1e-3):
            break
        grow = bool(state[1])
    out = ranked(seen.withColumn("score", F.col("deg") * (F.col("low") + F.col("high")) / 2), k)
    return out.join(apart.select("source", "certified"), "source").select("source", "rank", "node", "score", (F.col("deg") * F.col("low")).alias("low"), (F.col("deg") * F.col("high")).alias("high"), "certified")


def _passes(g: Lists, at: np.ndarray):
    """(from, to, neighbours, where each node's begin) of some of the nodes ``at`` after others, a bounded number of edges at a time."""
    size = g.out_deg[at]
    edge = np.cumsum(size)
    cuts = np.unique(np.append(np.searchsorted(edge, np.arange(0, edge[-1], PASSED)), len(at)))
    for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
        a, b = g.first[at[lo]], g.first[at[hi - 1] + 1]
        to = g.dst[a:b] if at[hi - 1] - at[lo] == hi - lo - 1 else g.dst[runs(g.first[at[lo:hi]], size[lo:hi])]
        yield lo, hi, to, edge[lo:hi] - size[lo:hi] - (edge[lo] - size[lo])


def run_on(g: Lists, source: int, k: int, alpha: float = 0.2, tau: float = 1e-5, u: float = 1e-5, most_rounds: int = 400, sweeps: int = 4) -> tuple[np.ndarray, np.ndarray, np.ndarray, bool, int]:
    """(places, low, high, certified, edges visited) of the first k, for lists that one worker holds."""
    s, n, work = g.place(source), g.n, 0
    seen = np.zeros(n, bool)
    seen[s] = True
    low, high, top, grow, certified = np.zeros(n), np.zeros(n), 1.0, True, False
    low[s] = high[s] = 1.0
    order = np.array([s])
    for _ in range(most_rounds):
        if grow:
            at, grown = np.flatnonzero(seen), seen.copy()
            for _, _, to, _ in _passes(g, at):
                grown[to] = True
            fresh = np.flatnonzero(grown & ~seen)
            seen, high[fresh] = grown, top
        at = np.flatnonzero(seen)
        # What lies outside is 0 in low and ``top`` in high. Every node of an undirected graph has an edge, so no run is empty.
        size, edges = g.out_deg[at], int(g.out_deg[at].sum())
        high[~seen] = top
        for _ in range(sweeps):
            new = np.empty((2, len(at)))
            for lo, hi, to, start in _passes(g, at):
                new[0, lo:hi], new[1, lo:hi] = np.add.reduceat(low[to], start), np.add.reduceat(high[to], start)
            low[at], high[at] = (1 - alpha) * new / size
            low[s] = high[s] = 1.0
            work += 2 * edges
        border = np.zeros(len(at), bool)
        if len(at) < n:
            for lo, hi, to, start in _passes(g, at):
                border[lo:hi] = np.logical_or.reduceat(~seen[to], start)
        top = (1 - alpha) * float(high[at[border]].max(initial=0.0))
        a, b = low[at] * g.out_deg[at], high[at] * g.out_deg[at]
        order = at[np.lexsort((at, -np.round(a, 12)))]
        bar = (a.max(initial=0.0) if not len(at) else np.sort(a)[::-1][min(k, len(at)) - 1]) * (1 + u) if len(at) >= k else 0.0
        rest = order[k:]
        rival = float((high[rest] * g.out_deg[rest]).max(initial=0.0))
        outside = top * float(g.out_deg.max())
        certified = bar >= rival and bar >= outside and len(at) >= min(k, n)
        if certified or (bar >= outside and (b - a).max() < tau * 1e-3):
            break
        grow = bar < outside
    mid = (low + high) / 2 * g.out_deg
    at = np.flatnonzero(seen)
    first = at[np.lexsort((at, -np.round(mid[at], 12)))][:k]
    return first, low[first] * g.out_deg[first], high[first] * g.out_deg[first], certified, work


def _on_lists(graph: Graph, sources: DataFrame, k: int, alpha: float, tau: float, u: float, most_rounds: int, sweeps: int, beyond) -> DataFrame:
    def run(g, ids):
        for s in ids:
            place, low, high, certified, _ = run_on(g, s, k, alpha, tau, u, most_rounds, sweeps)
            yield pd.DataFrame({"source": s, "rank": np.arange(1, len(place) + 1), "node": g.nodes[place], "score": (low + high) / 2, "low": low, "high": high, "certified": certified})

    return on_lists(graph, sources, run, "source long, rank int, node long, score double, low double, high double, certified boolean", beyond, whole=True)
