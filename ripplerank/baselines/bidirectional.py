"""Reverse push from targets met by walks from the source, alone or with stored hubs."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rng import uniform
from ..operators.exact import ranked
from ..operators.meet import met as meeting
from ..operators.meet import states
from ..operators.push import reverse_push
from ..operators.walks import at_source, walk
from ..params import bidirectional_settings as settings_of
from ..plans.state import cut, table_bytes
from ..sources.graphs import Graph


def settings(graph: Graph, eps: float, delta: float | None, p_fail: float | None) -> tuple[float, int]:
    return settings_of(graph.n, graph.m, eps, delta, p_fail)


def bidirectional(graph: Graph, pairs: DataFrame, alpha: float = 0.2, eps: float = 0.5, delta: float | None = None, p_fail: float | None = None, seed: int = 5, reverse: DataFrame | None = None, log: list | None = None) -> DataFrame:
    """(source, node, score) of the (source, target) pairs."""
    r_max, n_walks = settings(graph, eps, delta, p_fail)
    if reverse is None:
        reverse = reverse_push(graph, pairs.select("target").distinct(), alpha, r_max, log=log)
    ends = walk(graph, at_source(pairs.select("source").distinct(), n_walks), alpha, "endpoint", seed, log=log).groupBy("source", "node").agg((F.count("*") / n_walks).alias("share"))
    met = ends.join(reverse.filter("residue > 0"), "node").groupBy("source", "target").agg(F.sum(F.col("share") * F.col("residue")).alias("w"))
    bank = reverse.filter("reserve > 0").join(pairs.select("source").distinct(), F.col("node") == F.col("source")).select("source", "target", "reserve")
    return pairs.join(met, ["source", "target"], "left").join(bank, ["source", "target"], "left").select("source", F.col("target").alias("node"), (F.coalesce("w", F.lit(0.0)) + F.coalesce("reserve", F.lit(0.0))).alias("score"))


def bidirectional_topk(graph: Graph, sources: DataFrame, k: int, alpha: float = 0.2, eps: float = 0.5, delta: float | None = None, seed: int = 5, index: HubIndex | None = None, log: list | None = None) -> DataFrame:
    """(source, rank, node, score) with all nodes as targets; with an index, hubs' reverse states are stored ones, and walks that meet a hub take a stored end.

    Reverse pushes do not depend on the source: one state serves all sources.
    On a graph whose neighbours are sent to every worker, states are met where they are made.
    """
    r_max, n_walks = settings(graph, eps, delta, None)
    targets = graph.nodes.select(F.col("node").alias("target"))
    live = targets if index is None else targets.join(index.hubs, F.col("target") == F.col("hub"), "left_anti")
    starts = at_source(sources, n_walks)
    ends = walk(graph, starts, alpha, "endpoint", seed, log=log) if index is None else spliced(graph, starts, alpha, seed, index)
    share = cut(ends.groupBy("source", "node").agg((F.count("*") / n_walks).alias("share")), "shares")
    if graph.sent:
        own = sources.select("source", F.col("source").alias("node"), F.lit(1.0).alias("x"))
        got = meeting(graph, live, alpha, r_max, share.withColumnRenamed("share", "x"), own, log=log)
        scored = got.select("source", "target", (F.col("of_residue") + F.col("of_reserve")).alias("score"))
        reverse = None if index is None else index.reverse
    else:
        reverse, scored = reverse_push(graph, live, alpha, r_max, log=log), None
        reverse = reverse if index is None else index.reverse.unionByName(reverse)
    if reverse is not None:
        met = share.join(reverse.filter("residue > 0"), "node").select("source", "target", (F.col("share") * F.col("residue")).alias("score"))
        bank = reverse.filter("reserve > 0").join(sources.select("source"), F.col("node") == F.col("source")).select("source", "target", F.col("reserve").alias("score"))
        scored = met.unionByName(bank) if scored is None else scored.unionByName(met).unionByName(bank)
    return ranked(scored.groupBy("source", F.col("target").alias("node")).agg(F.sum("score").alias("score")), k)


@dataclass
class HubIndex:
    hubs: DataFrame  # hub
    reverse: DataFrame  # target, node, residue, reserve
    ends: DataFrame  # hub, no, endpoint
    walks: int  # stored ends of a hub

    def bytes(self) -> int:
        return table_bytes(self.reverse) + table_bytes(self.ends)


def build_hub_index(graph: Graph, hubs: int, alpha: float = 0.2, eps: float = 0.5, delta: float | None = None, seed: int = 9, walks: int | None = None) -> HubIndex:
    """Reverse states and stored walk ends of the nodes of largest in-degree."""
    r_max, n_walks = settings(graph, eps, delta, None)
    chosen = cut(graph.nodes.orderBy(F.desc("in_deg"), "node").limit(hubs).select(F.col("node").alias("hub")), "hubs")
    walks = walks or n_walks
    ends = walk(graph, at_source(chosen.withColumnRenamed("hub", "source"), walks), alpha, "endpoint", seed)
    ends = cut(ends.select(F.col("source").alias("hub"), F.col("walk_id").alias("no"), F.col("node").alias("endpoint")), "hub-ends")
    reverse = (states if graph.sent else reverse_push)(graph, chosen.withColumnRenamed("hub", "target"), alpha, r_max)
    return HubIndex(chosen, cut(reverse, "hub-reverse"), ends, walks)


def spliced(graph: Graph, starts: DataFrame, alpha: float, seed: int, index: HubIndex) -> DataFrame:
    """(source, walk_id, node): ends of walks; one that comes to a hub ends where one of the hub's stored walks did."""
    trail = walk(graph, starts, alpha, "visit", seed)
    # A walk without memory: what follows its first hub is a fresh walk from there.
    met = trail.join(index.hubs, F.col("node") == F.col("hub")).groupBy("source", "walk_id").agg(F.min_by("hub", "step").alias("hub"))
    last = trail.groupBy("source", "walk_id").agg(F.max_by("node", "step").alias("node"))
    pick = F.floor(uniform(seed, "hub", F.col("source"), F.col("walk_id"), mode="xx") * index.walks).cast("long")
    stored = met.withColumn("no", pick).join(index.ends, ["hub", "no"]).select("source", "walk_id", "endpoint")
    return last.join(stored, ["source", "walk_id"], "left").select("source", "walk_id", F.coalesce("endpoint", "node").alias("node"))
