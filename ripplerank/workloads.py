"""Experiments: grids of methods, answer sizes and settings over many sources.

A run is a row of a map over sources on neighbour lists; its seconds are those
of the method alone, on one core. Each run is judged against exact scores of
the same source, and its work (edges visited, walk steps) is counted, which
compares methods on any machine.
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .baselines import block_solver as bs
from .baselines.bidirectional import settings_of
from .baselines.local_bounds import run_on
from .baselines.push_walk import walks_needed
from .operators import local
from .params import PprParams
from .sources.graphs import Graph

#: Rounds of the exact scores: what still walks after them is 0.8^110, some 2e-11.
TRUTH = 110
_RUN = "source long, method string, k int, x double, seconds double, precision double, ndcg double, work double, rounds int, certified boolean"


def powers(most: int) -> list[int]:
    return [2**i for i in range(int(math.log2(max(1, most))) + 1)]


def judged(found: np.ndarray, truth: np.ndarray, order: np.ndarray, k: int) -> tuple[float, float]:
    """Precision and NDCG of places in order of rank; ``order`` are the true first places."""
    k = min(k, len(order))
    gain = np.log2(np.arange(k) + 2.0)
    best = ((2 ** truth[order[:k]] - 1) / gain).sum()
    got = ((2 ** truth[found[:k]] - 1) / gain[: len(found[:k])]).sum()
    return len(set(found[:k].tolist()) & set(order[:k].tolist())) / k, got / best


def precise(rho: float, params: PprParams) -> Callable:
    def run(g, source, ks, index):
        for k in ks:
            a = local.precise_topk(g, source, k, rho, params)
            yield k, a.seconds, a.node, a.forward + a.reverse + a.steps, a.rounds, bool(a.certified.sum() >= math.ceil(rho * k - 1e-12))

    return run


def single(score: Callable) -> Callable:
    """A method that scores all nodes once, whatever k."""

    def run(g, source, ks, index):
        began = time.perf_counter()
        got, work = score(g, source, index)
        spent = time.perf_counter() - began
        for k in ks:
            yield k, spent, local.ranked(got, g.nodes, k), work, 1, False

    return run


def _accelerated(g, source, ks, index):
    for k in ks:
        began = time.perf_counter()
        got, rounds, apart = g.accelerated(g.place(source), 0.2, k)
        yield k, time.perf_counter() - began, local.ranked(got, g.nodes, k), rounds * g.m, rounds, apart


def _local_bounds(g, source, ks, index):
    for k in ks:
        began = time.perf_counter()
        place, _, _, certified, work = run_on(g, source, k)
        yield k, time.perf_counter() - began, place, work, 1, certified


def _solver(g, source, index):
    return index.solve(g, g.place(source))


class Blocks:
    """The block solver on lists: hubs of largest degree, blocks of the rest inverted, the hubs' system solved by iteration."""

    def __init__(self, g: local.Lists, alpha: float = 0.2, most_block: int = 400):
        self.alpha, n = alpha, g.n
        order = np.lexsort((g.nodes, -(g.out_deg + g.in_deg)))
        share = 0.05
        while True:
            hubs = np.sort(order[: max(1, int(n * share))])
            is_hub = np.zeros(n, bool)
            is_hub[hubs] = True
            inner = ~is_hub[g.src] & ~is_hub[g.dst]
            a, b = g.src[inner], g.dst[inner]
            label = np.arange(n)
            while True:
                new = label.copy()
                np.minimum.at(new, b, label[a])
                np.minimum.at(new, a, label[b])
                new = new[new]
                if (new == label).all():
                    break
                label = new
            size = np.bincount(label[~is_hub], minlength=n)
            if size.max(initial=0) <= most_block or share >= 1:
                break
            share *= 1.3
        self.is_hub, self.hubs, self.blocks = is_hub, hubs, []
        spoke = np.flatnonzero(~is_hub)
        spoke = spoke[np.argsort(label[spoke], kind="stable")]
        edge = np.flatnonzero(np.append(True, np.diff(label[spoke]) != 0)) if len(spoke) else np.zeros(0, np.int64)
        place = np.zeros(n, np.int64)
        by = np.argsort(label[a], kind="stable")
        a, b = a[by], b[by]
        for lo, hi in zip(edge, np.append(edge[1:], len(spoke)), strict=True):
            of = spoke[lo:hi]
            place[of] = np.arange(len(of))
            h = np.eye(len(of))
            x, y = np.searchsorted(label[a], [label[of[0]], label[of[0]] + 1])
            np.add.at(h, (place[b[x:y]], place[a[x:y]]), -(1 - alpha) / g.out_deg[a[x:y]])
            self.blocks.append((of, np.linalg.inv(h) if len(of) > 1 or h[0, 0] != 1 else None))
        self.cross = g.src, g.dst, (1 - alpha) / g.out_deg[g.src]

    def bytes(self) -> int:
        return sum(8 * len(of) if x is None else x.nbytes for of, x in self.blocks) + sum(x.nbytes for x in self.cross)

    def inner(self, x: np.ndarray) -> np.ndarray:
        out = np.zeros(len(x))
        alone = np.concatenate([of for of, inv in self.blocks if inv is None] or [np.zeros(0, np.int64)])
        out[alone] = x[alone]
        for of, inv in self.blocks:
            if inv is not None:
                out[of] = inv @ x[of]
        return out

    def solve(self, g: local.Lists, s: int, eps: float = 1e-10) -> tuple[np.ndarray, int]:
        src, dst, w = self.cross
        to_hub, from_hub = self.is_hub[dst], self.is_hub[src]

        def sent(x, keep):
            return np.bincount(dst[keep], w[keep] * x[src[keep]], minlength=g.n)

        e, rounds = np.zeros(g.n), math.ceil(math.log(eps) / math.log(1 - self.alpha))
        e[s] = self.alpha
        e1, e2 = np.where(self.is_hub, 0, e), np.where(self.is_hub, e, 0)
        b = e2 + sent(self.inner(e1), to_hub & ~from_hub)
        x = b
        for _ in range(rounds):
            x = b + sent(x, to_hub & from_hub) + sent(self.inner(sent(x, ~to_hub & from_hub)), to_hub & ~from_hub)
        return x + self.inner(e1 + sent(x, ~to_hub & from_hub)), rounds * g.m


def power(g, source, index):
    return g.power(g.place(source), 0.2, TRUTH), TRUTH * g.m


def endpoint(kind: str, walks: int) -> Callable:
    def score(g, source, index):
        s = g.place(source)
        w, st, place, taken = g.walk(np.full(walks, s), np.full(walks, source), np.arange(walks), 0.2, kind, 42)
        return np.bincount(place, local.weights(kind, 0.2, st), minlength=g.n) / walks, taken

    return score


def pushes(eps: float = 0.5) -> Callable:
    return lambda g, source, index: local.push_walk(g, source, eps, index=index)


def meets(eps: float = 0.5) -> Callable:
    return lambda g, source, index: local.bidirectional(g, source, eps, index=index)


EXACT = {"precise_topk": precise(1.0, PprParams()), "accelerated_exact": _accelerated, "local_bounds": _local_bounds, "block_solver": single(_solver), "power_iteration": single(power)}
APPROXIMATE = {"precise_topk": precise(0.99, PprParams()), "push_walk": single(pushes()), "push_walk_indexed": single(pushes()), "bidirectional": single(meets()), "bidirectional_hub": single(meets())}
#: Methods that need a symmetric graph.
UNDIRECTED = {"accelerated_exact", "local_bounds"}
HUBS = 50


def build_index(g: local.Lists, method: str, eps: float = 0.5):
    if method == "push_walk_indexed":
        return local.walk_index(g, eps)
    if method == "bidirectional_hub":
        return local.hub_index(g, min(HUBS, g.n), *settings_of(g.n, g.m, eps, None, None))
    return Blocks(g) if method == "block_solver" else None


def index_bytes(index) -> int:
    if isinstance(index, Blocks):
        return index.bytes()
    if isinstance(index, dict):
        return index["ends"].nbytes + sum(x.nbytes for s in index["states"] for x in s)
    return sum(x.nbytes for x in index)


def runs(graph: Graph, sources: DataFrame, methods: dict[str, Callable], ks: list[int], eps: dict[str, float] | None = None, x: dict[str, float] | None = None) -> DataFrame:
    """A row for each source, method and k: seconds, precision, NDCG, work. Indexes are built once, on the driver, and sent."""
    g = graph.small_lists.value
    built = {m: build_index(g, m.split(" ")[0], (eps or {}).get(m, 0.5)) for m in methods}
    spark = sources.sparkSession
    shared, held, x = graph.small_lists, spark.sparkContext.broadcast(built), x or {}

    def run(frames):
        g, indexes = shared.value, held.value
        for f in frames:
            for s in f["source"].tolist():
                truth = g.power(g.place(s), 0.2, TRUTH)
                order, rows = local.ranked(truth, g.nodes, max(ks)), []
                for name, method in methods.items():
                    for k, seconds, found, work, rounds, certified in method(g, s, ks, indexes[name]):
                        rows.append((s, name, k, x.get(name, 0.0), seconds, *judged(found, truth, order, k), float(work), rounds, certified))
                yield pd.DataFrame(rows, columns=[c.split(" ")[0] for c in _RUN.split(", ")])

    return sources.select("source").repartition(4 * spark.sparkContext.defaultParallelism, "source").mapInPandas(run, _RUN)


def means(rows: DataFrame, graph: Graph, *keys: str) -> DataFrame:
    out = rows.groupBy("method", "k", *keys).agg(F.round(F.avg("precision"), 6).alias("precision"), F.round(F.avg("ndcg"), 6).alias("ndcg"), F.round(F.avg("seconds"), 5).alias("seconds"), F.round(F.avg("work"), 0).alias("work"), F.round(F.avg("rounds"), 2).alias("rounds"), F.round(F.avg(F.col("certified").cast("double")), 4).alias("certified"), F.count("*").alias("sources"))
    return out.withColumn("graph", F.lit(graph.name))


def grid(graph: Graph, sources: DataFrame, methods: dict[str, Callable], ks: list[int]) -> DataFrame:
    usable = {m: f for m, f in methods.items() if not (graph.directed and m in UNDIRECTED)}
    return means(runs(graph, sources, usable, ks), graph)


def rho_sweep(graph: Graph, sources: DataFrame, k: int, rhos: tuple[float, ...] = (0.5, 0.6, 0.7, 0.8, 0.9, 0.95, 0.99, 1.0)) -> DataFrame:
    methods = {f"rho={r}": precise(r, PprParams()) for r in rhos}
    return means(runs(graph, sources, methods, [k], x={f"rho={r}": r for r in rhos}), graph, "x")


ABLATIONS = {
    "all": {}, "endpoint walks": {"walk_kind": "endpoint"}, "flat reverse": {"push_rule": "flat"}, "no reverse": {"use_reverse": False}, "no forward": {"use_forward": False},
    "no envelope": {"use_envelope": False}, "fixed walks": {"fixed_open": True}, "printed schedule": {"gate": "off"}, "printed range": {"range_mode": "paper", "use_envelope": False, "gate": "off"}, "central spread": {"spread": "central"}, "fixpoint": {"fixpoint": True}, "exact fallback": {"fallback": "power"},
}


def ablation(graph: Graph, sources: DataFrame, k: int, most_rounds: int = 14) -> DataFrame:
    methods = {name: precise(1.0, replace(PprParams(max_rounds=most_rounds), **change)) for name, change in ABLATIONS.items()}
    return means(runs(graph, sources, methods, [k]), graph)


def tightening(graph: Graph, sources: DataFrame, k: int, steps: int = 6) -> DataFrame:
    """Approximate methods with ever smaller relative errors, up to the step at which all answers are right; the adaptive method beside them."""
    methods, eps = {"precise_topk": precise(1.0, PprParams())}, {}
    for i in range(steps):
        e = 0.5 / 2 ** (i / 2)  # walks grow by the square of the error: time doubles
        for name, f in (("push_walk", pushes), ("push_walk_indexed", pushes), ("bidirectional", meets), ("bidirectional_hub", meets)):
            methods[f"{name} {i}"], eps[f"{name} {i}"] = single(f(e)), e
    rows = means(runs(graph, sources, methods, [k], eps, eps), graph, "x").withColumn("step", F.split("method", " ")).withColumns({"method": F.element_at("step", 1), "step": F.coalesce(F.try_element_at("step", F.lit(2)).cast("int"), F.lit(0))})
    exact = rows.filter("precision >= 1").groupBy(F.col("method").alias("m")).agg(F.min("step").alias("reached"))
    return rows.join(exact, F.col("method") == F.col("m"), "left").filter("reached is null or step <= reached").drop("m").withColumnRenamed("x", "eps")


def errors_by_rank(graph: Graph, sources: DataFrame, k: int = 500) -> DataFrame:
    """(method, rank, error): mean distance of estimates from scores at each true rank, with as many walks for each of the plain ones as push_walk asks for."""
    shared = graph.small_lists
    k = min(k, graph.n)
    walks = math.ceil(walks_needed(0.5, 1 / graph.n, 1 / graph.n))

    def run(frames):
        g = shared.value
        for f in frames:
            for s in f["source"].tolist():
                truth = g.power(g.place(s), 0.2, TRUTH)
                order = local.ranked(truth, g.nodes, k)
                a = local.precise_topk(g, s, k, 1.0, PprParams())
                mine = np.zeros(g.n)
                mine[a.node] = a.score
                tried = {"precise_topk": mine, "push_walk": local.push_walk(g, s)[0]} | {f"mc_{kind}": endpoint(kind, walks)(g, s, None)[0] for kind in ("endpoint", "discount", "visit")}
                for name, score in tried.items():
                    yield pd.DataFrame({"method": name, "rank": np.arange(1, k + 1), "error": np.abs(score - truth)[order]})

    rows = sources.select("source").repartition(4 * sources.sparkSession.sparkContext.defaultParallelism, "source").mapInPandas(run, "method string, rank int, error double")
    return rows.groupBy("method", "rank").agg(F.avg("error").alias("error"))


def index_costs(graph: Graph) -> list[tuple]:
    """(graph, method, seconds, bytes) of building each index, and the graph's own bytes."""
    g, out = graph.small_lists.value, [(graph.name, "graph", 0.0, 12 * graph.m), (graph.name, "precise_topk", 0.0, 0)]
    for method in ("push_walk_indexed", "bidirectional_hub", "block_solver"):
        began = time.perf_counter()
        index = build_index(g, method)
        out.append((graph.name, method, round(time.perf_counter() - began, 4), int(index_bytes(index))))
    return out
