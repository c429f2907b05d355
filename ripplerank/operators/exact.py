"""Exact scores by iteration, and ranking of scores.

A round sends every node's mass along its edges. One extra row per node
carries what stays, so that a round is one join and one aggregation, and
rounds chain into one plan between cuts.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..params import rounds_for
from ..plans.state import cut
from ..sources.graphs import Graph
from . import blocks
from .local import ranked as local_ranked
from .parts import on_lists

#: Rounds in one plan.
CHAIN = 10


def power_iteration(graph: Graph, sources: DataFrame, alpha: float = 0.2, rounds: int | None = None, tol: float | None = None, start: DataFrame | None = None) -> DataFrame:
    """(source, node, score): each round banks alpha of the mass and sends on the rest.

    All mass is at the source, or as ``start`` (source, node, mass) has it.
    Graphs of more than ``blocks.FROM_EDGES`` edges go by what a source reaches, or by blocks, smaller ones by joins.
    """
    rounds = rounds or (rounds_for(alpha, tol) if tol else 100)
    if graph.m > blocks.FROM_EDGES:
        if start is None and not graph.listed:
            return power_on_lists(graph, sources, rounds, alpha, lambda left: blocks.power(graph, left, alpha, rounds))
        return blocks.power(graph, sources, alpha, rounds, start)
    state = sources.select("source", F.col("source").alias("node"), F.lit(1.0).alias("mass"), F.lit(0.0).alias("score")) if start is None else start.select("source", "node", "mass", F.lit(0.0).alias("score"))
    edges, stays = graph.with_stay, F.col("dst").isNull()
    for i in range(rounds):
        step = state.join(edges, F.col("node") == F.col("src"))
        state = (
            step.select("source", F.coalesce("dst", "node").alias("node"), F.when(stays, 0.0).otherwise((1 - alpha) * F.col("mass") / F.col("out_deg")).alias("mass"), F.when(stays, F.col("score") + alpha * F.col("mass")).otherwise(0.0).alias("score"))
            .groupBy("source", "node")
            .agg(F.sum("mass").alias("mass"), F.sum("score").alias("score"))
        )
        if i % CHAIN == CHAIN - 1 and i < rounds - 1:
            state = cut(state, "power")
    return state.select("source", "node", "score").filter("score > 0")


def ranked(scores: DataFrame, k: int | None = None) -> DataFrame:
    """rank by score (12 digits), ties by node. Per source the first k only are kept by each task before the exchange."""
    order = Window.partitionBy("source").orderBy(F.desc(F.round("score", 12)), "node")
    out = scores.withColumn("rank", F.row_number().over(order))
    return out if k is None else out.filter(F.col("rank") <= k)


def single_source(graph: Graph, sources: DataFrame, alpha: float = 0.2, rounds: int = 100) -> DataFrame:
    return power_iteration(graph, sources, alpha, rounds)


def topk(graph: Graph, sources: DataFrame, k: int, alpha: float = 0.2, rounds: int = 100) -> DataFrame:
    return ranked(power_iteration(graph, sources, alpha, rounds), k)


def pair(scores: DataFrame, target: int) -> DataFrame:
    return scores.filter(F.col("node") == target)


def accelerated_exact(graph: Graph, sources: DataFrame, alpha: float = 0.2, rounds: int | None = None, tol: float | None = None) -> DataFrame:
    """Two-term Chebyshev recurrence: the error shrinks by about half a round at alpha = 0.2; rounds follow from ``tol`` unless given.

    It needs the real spectrum of an undirected graph; for a directed one the
    rounds are those of ``power_iteration``.
    """
    if graph.directed:
        return power_iteration(graph, sources, alpha, tol=tol or 1e-10)
    rho = 1 - alpha
    rounds = rounds or math.ceil(math.log((tol or 1e-10) / 2) / math.log(rho / (1 + math.sqrt(1 - rho * rho))))
    if graph.m > blocks.FROM_EDGES:
        return blocks.chebyshev(graph, sources, alpha, rounds)
    weight, edges, stays = 1.0, graph.with_stay, F.col("dst").isNull()
    state = sources.select("source", F.col("source").alias("node"), F.lit(0.0).alias("cur"), F.lit(0.0).alias("prev"))
    for i in range(rounds):
        weight = 1.0 if i == 0 else 2 / (2 - rho * rho) if i == 1 else 1 / (1 - rho * rho * weight / 4)
        moved = state.join(edges, F.col("node") == F.col("src")).select(
            "source", F.coalesce("dst", "node").alias("node"), F.when(stays, 0.0).otherwise(rho * F.col("cur") / F.col("out_deg")).alias("sent"), F.when(stays, F.col("cur")).otherwise(0.0).alias("cur"), F.when(stays, F.col("prev")).otherwise(0.0).alias("prev")
        )
        got = moved.groupBy("source", "node").agg(F.sum("sent").alias("sent"), F.sum("cur").alias("cur"), F.sum("prev").alias("prev"))
        start = F.when(F.col("node") == F.col("source"), alpha).otherwise(0.0)
        state = got.select("source", "node", (weight * (start + F.col("sent") - F.col("prev")) + F.col("prev")).alias("next"), F.col("cur").alias("prev")).withColumnRenamed("next", "cur")
        if i % CHAIN == CHAIN - 1 and i < rounds - 1:
            state = cut(state, "chebyshev")
    return state.select("source", "node", F.col("cur").alias("score"))


def _mapped(graph: Graph, sources: DataFrame, scores, beyond=None) -> DataFrame:
    """(source, node, score) of ``scores(lists, source)``, a row of a map for each source."""

    def run(g, ids):
        for s in ids:
            node, score = scores(g, s)
            yield pd.DataFrame({"source": s, "node": node, "score": score})

    return on_lists(graph, sources, run, "source long, node long, score double", beyond)


def power_on_lists(graph: Graph, sources: DataFrame, rounds: int, alpha: float = 0.2, beyond=None) -> DataFrame:
    """``power_iteration`` on neighbour lists that a task holds."""

    def scores(g, s):
        x = g.power(g.place(s), alpha, rounds)
        place = np.flatnonzero(x > 0)
        return g.nodes[place], x[place]

    return _mapped(graph, sources, scores, beyond)


def first_scores(graph: Graph, sources: DataFrame, k: int, rounds: int, alpha: float = 0.2) -> DataFrame:
    """(source, rank, node, score) of the k first of ``power_iteration``, ranked where they are made."""

    def scores(g, s):
        x = g.power(g.place(s), alpha, rounds)
        place = local_ranked(x, g.nodes, k)
        place = place[x[place] > 0]
        return g.nodes[place], x[place]

    return ranked(_mapped(graph, sources, scores, lambda left: ranked(blocks.power(graph, left, alpha, rounds), k).drop("rank")), k)


def accelerated_topk(graph: Graph, sources: DataFrame, k: int, alpha: float = 0.2, tol: float = 1e-10) -> DataFrame:
    """(source, rank, node, score) by Chebyshev rounds that end once the k first are apart; undirected graphs, of which a task holds what a source reaches, else all rounds by blocks or joins."""
    if graph.directed:
        return ranked(accelerated_exact(graph, sources, alpha, tol=tol), k)

    def scores(g, s):
        x, _, _ = g.accelerated(g.place(s), alpha, k, tol)
        place = local_ranked(x, g.nodes, k)
        rest = g.elsewhere(k - len(place))
        return np.append(g.nodes[place], rest), np.append(x[place], np.zeros(len(rest)))

    return ranked(_mapped(graph, sources, scores, lambda left: ranked(accelerated_exact(graph, left, alpha, tol=tol), k).drop("rank")), k)
