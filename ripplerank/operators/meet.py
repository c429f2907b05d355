"""Reverse pushes from many targets, met with what lies at nodes: for graphs whose neighbours are sent to every worker.

No state leaves its task: targets are dealt to tasks, some are pushed from at a
time, and what is passed on is one row for each source and target that meet.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import bidirectional_settings
from ..plans.state import cut, cut_with
from ..sources.graphs import Graph
from .local import CELLS, runs


def _by_node(rows: DataFrame, nodes: np.ndarray, every: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(source, node, x) as lists by place of the node: (first, number of the source, x)."""
    t = rows.select("source", "node", "x").toArrow()
    place, who = np.searchsorted(nodes, t["node"].to_numpy()), np.searchsorted(every, t["source"].to_numpy())
    order = np.lexsort((who, place))
    return np.searchsorted(place[order], np.arange(len(nodes) + 1)), who[order], t["x"].to_numpy()[order]


def _sums(row: np.ndarray, node: np.ndarray, state: np.ndarray, lists: tuple, width: int, count: int) -> np.ndarray:
    """For each row of states and each source, the sum over nodes of state times x."""
    first, who, x = lists
    live = np.flatnonzero((state > 0) & (first[node + 1] > first[node]))
    size, out = first[node[live] + 1] - first[node[live]], np.zeros(count * width)
    edge = np.cumsum(size)
    if not len(live):
        return out
    cuts = np.unique(np.append(np.searchsorted(edge, np.arange(0, edge[-1], CELLS)), len(live)))
    for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):  # a bounded number of meetings at a time
        i, many = live[lo:hi], size[lo:hi]
        at = runs(first[node[i]], many)
        out += np.bincount(np.repeat(row[i] * width, many) + who[at], np.repeat(state[i], many) * x[at], minlength=count * width)
    return out


def met(graph: Graph, targets: DataFrame, alpha: float, r_max: float, on_residue: DataFrame, on_reserve: DataFrame, stored: dict | None = None, log: list | None = None) -> DataFrame:
    """(source, target, of_residue, of_reserve): reverse residues of the target times ``on_residue``'s x of their nodes, and reserves times ``on_reserve``'s.

    Pairs that meet in no node have no row. ``stored``: a hub index of
    ``local.hub_index``, whose targets are not pushed from again.
    """
    shared, spark = graph.neighbours, graph.nodes.sparkSession
    every = np.sort(on_residue.select("source").union(on_reserve.select("source")).distinct().toArrow()["source"].to_numpy())
    width = max(1, len(every))
    held = spark.sparkContext.broadcast((every, _by_node(on_residue, shared.value.nodes, every), _by_node(on_reserve, shared.value.nodes, every), stored))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = shared.value.whole
        every, a, b, stored = held.value
        limit = np.full(g.n, r_max)

        def rows(t, row, node, residue, reserve, work):
            x, y = _sums(row, node, residue, a, width, len(t)), _sums(row, node, reserve, b, width, len(t))
            i = np.flatnonzero((x != 0) | (y != 0))
            yield pd.DataFrame({"source": every[i % width], "target": g.nodes[t[i // width]], "of_residue": x[i], "of_reserve": y[i], "work": 0})
            yield pd.DataFrame({"source": [-1], "target": [-1], "of_residue": [0.0], "of_reserve": [0.0], "work": [work]})

        for f in frames:
            t = np.searchsorted(g.nodes, f["target"].to_numpy())
            if stored is not None:
                for h in t[stored["number"][t] >= 0]:
                    node, residue, reserve = stored["states"][stored["number"][h]]
                    yield from rows(np.array([h]), np.zeros(len(node), np.int64), node, residue, reserve, 0)
                t = t[stored["number"][t] < 0]
            for part, row, node, residue, reserve, work in g.reverse_some(t, alpha, limit, max(1, CELLS // width)):
                yield from rows(part, row, node, residue, reserve, work)

    spread = targets.select("target").repartition(8 * spark.sparkContext.defaultParallelism, "target")
    out, seen = cut_with(spread.mapInPandas(run, "source long, target long, of_residue double, of_reserve double, work long"), "met", work=F.sum("work"))
    if log is not None:
        log.append({"phase": "reverse", "edge_visits": seen["work"] or 0})
    return out.filter("work = 0 and (of_residue <> 0 or of_reserve <> 0)").drop("work")


def states(graph: Graph, targets: DataFrame, alpha: float, r_max: float) -> DataFrame:
    """``push.reverse_push`` on lists that every worker holds: (target, node, residue, reserve)."""
    shared = graph.neighbours

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = shared.value.whole
        for f in frames:
            for t, row, node, residue, reserve, _ in g.reverse_some(np.searchsorted(g.nodes, f["target"].to_numpy()), alpha, np.full(g.n, r_max)):
                yield pd.DataFrame({"target": g.nodes[t[row]], "node": g.nodes[node], "residue": residue, "reserve": reserve})

    spread = targets.select("target").repartition(targets.sparkSession.sparkContext.defaultParallelism, "target")
    return spread.mapInPandas(run, "target long, node long, residue double, reserve double")


def left_by_push(graph: Graph, sources: DataFrame, alpha: float, r_max: float) -> DataFrame:
    """``push.forward_push`` on such lists: (source, node, deg, residue, reserve)."""
    shared = graph.neighbours

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = shared.value.whole
        for f in frames:
            for s in f["source"].tolist():
                residue, reserve = np.zeros(g.n), np.zeros(g.n)
                residue[g.place(s)] = 1.0
                g.forward(residue, reserve, alpha, r_max)
                i = np.flatnonzero((residue > 0) | (reserve > 0))
                yield pd.DataFrame({"source": s, "node": g.nodes[i], "deg": g.out_deg[i], "residue": residue[i], "reserve": reserve[i]})

    spread = sources.select("source").repartition(sources.sparkSession.sparkContext.defaultParallelism, "source")
    return cut(spread.mapInPandas(run, "source long, node long, deg long, residue double, reserve double"), "forward")


def bidirectional(graph: Graph, sources: DataFrame, eps: float = 0.5, alpha: float = 0.2, seed: int = 5, index: dict | None = None) -> DataFrame:
    """``local.bidirectional`` for many sources at once: (source, node, score) of the scores that are not 0."""
    r_max, walks = bidirectional_settings(graph.n, graph.m, eps, None, None)
    spark = graph.nodes.sparkSession
    shared, held = graph.neighbours, spark.sparkContext.broadcast(index)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g, index = shared.value.whole, held.value
        splice = None if index is None else (index["number"], index["first"], index["ends"])
        for f in frames:
            for s in f["source"].tolist():
                _, _, ends, _ = g.walk(np.full(walks, g.place(s)), np.full(walks, s), np.arange(walks), alpha, "endpoint", seed, splice=splice)
                place, many = np.unique(ends, return_counts=True)
                yield pd.DataFrame({"source": s, "node": g.nodes[place], "x": many / walks})

    spread = sources.select("source").repartition(2 * spark.sparkContext.defaultParallelism, "source")
    share = cut(spread.mapInPandas(run, "source long, node long, x double"), "shares")
    own = sources.select("source", F.col("source").alias("node"), F.lit(1.0).alias("x"))
    got = met(graph, graph.nodes.select(F.col("node").alias("target")), alpha, r_max, share, own, index)
    return got.select("source", F.col("target").alias("node"), (F.col("of_residue") + F.col("of_reserve")).alias("score"))
