"""Local pushes: forward from sources, backward from targets.

Both run in rounds over all active nodes of all sources at once. Any batch of
single pushes keeps the identity between scores, reserves and residues, so a
round may push everything that is over its threshold. States are written each
round and can be resumed with a lower threshold.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.state import cut_with, rows_checked
from ..sources.graphs import Graph


#: Rounds in one plan.
CHAIN = 4


def init_forward(graph: Graph, sources: DataFrame) -> DataFrame:
    return sources.select("source").join(graph.nodes, F.col("source") == F.col("node")).select("source", "node", F.col("out_deg").alias("deg"), F.lit(1.0).alias("residue"), F.lit(0.0).alias("reserve"))


def _spread(act: DataFrame, lists: DataFrame, at: str, far: list[str]) -> DataFrame:
    """A row of each node that stays (``far`` null) and, if it is active, one for each neighbour in ``lists``."""
    met = act.join(lists, (F.col("node") == F.col(at)) & ((F.col("chunk") == 0) | F.col("act")), "left")
    stay = F.array(F.struct(*[F.lit(None).cast("long").alias(c) for c in far]))
    rows = F.when(~F.col("act") | F.col("chunk").isNull(), stay).when(F.col("chunk") > 0, F.arrays_zip(*far)).otherwise(F.concat(stay, F.arrays_zip(*far)))
    return met.select(*act.columns, F.explode(rows).alias("_far")).select(*act.columns, *[F.col(f"_far.{c}").alias(c) for c in far])


def forward_push(graph: Graph, sources: DataFrame, alpha: float, r_max: float, state: DataFrame | None = None, max_rounds: int = 500, log: list | None = None) -> DataFrame:
    """(source, node, deg, residue, reserve), every residue at most r_max * deg.

    A round is one join: a node meets its neighbours, and is told apart into
    the row that stays and, if it is active, a row for each neighbour. CHAIN
    rounds are one plan, so that rounds without work cost little and a query is
    a few jobs.
    """
    state = init_forward(graph, sources) if state is None else state
    most = graph.n * sources.count() if graph.wide else 0
    stays = F.col("dst").isNull()
    for i in range(0, max_rounds, CHAIN):
        for _ in range(CHAIN):
            act = state.withColumn("act", F.col("residue") > r_max * F.col("deg"))
            met = _spread(graph.streamed(act, most), graph.adjacency, "src", ["dst", "dst_deg"])
            state = (
                met.select(
                    "source", F.coalesce("dst", "node").alias("node"), F.when(stays, F.col("deg")).otherwise(F.col("dst_deg")).alias("deg"),
                    F.when(stays, F.when(F.col("act"), 0.0).otherwise(F.col("residue"))).otherwise((1 - alpha) * F.col("residue") / F.col("deg")).alias("residue"),
                    F.when(stays, F.col("reserve") + F.when(F.col("act"), alpha * F.col("residue")).otherwise(0.0)).otherwise(0.0).alias("reserve"),
                    F.when(stays & F.col("act"), F.col("deg")).otherwise(0).alias("work"),
                )
                .groupBy("source", "node")
                .agg(F.max("deg").alias("deg"), F.sum("residue").alias("residue"), F.sum("reserve").alias("reserve"), F.sum("work").alias("work"))
            )
        state, seen = cut_with(state, "forward", work=F.sum("work"), over=F.sum((F.col("residue") > r_max * F.col("deg")).cast("long")))
        if log is not None:
            log.append({"phase": "forward", "edge_visits": seen["work"] or 0})
        state = state.select("source", "node", "deg", "residue", "reserve")
        if not seen["over"]:
            return state
    raise RuntimeError(f"residues above the threshold after {max_rounds} rounds")


def push_threshold(rule: str, r_max: float, n: int, in_deg: Column, pilot: Column) -> Column:
    """``flat``: one for all nodes. ``cost_variance``: a push at v costs its in-degree and saves spread by its score."""
    if rule == "flat":
        return F.lit(r_max)
    return r_max * F.sqrt(in_deg / F.when(F.coalesce(pilot, F.lit(0.0)) > 0, pilot).otherwise(1.0 / n))


def grouped_reverse_push(graph: Graph, targets: DataFrame, alpha: float, r_max: float, pilot: DataFrame | None = None, rule: str = "cost_variance", state: DataFrame | None = None, max_rounds: int = 500, log: list | None = None) -> DataFrame:
    """(source, target, node, in_deg, residue, reserve) for all (source, target) at once.

    ``pilot`` holds rough scores (source, node, pilot); a missing one counts as 1/n.
    """
    if state is None:
        state = targets.select("source", "target").join(graph.nodes, F.col("target") == F.col("node")).select("source", "target", "node", "in_deg", F.lit(1.0).alias("residue"), F.lit(0.0).alias("reserve"))
    uniform_rule = rule == "flat"
    stays = F.col("to").isNull()
    over = F.col("residue") > push_threshold(rule, r_max, graph.n, F.col("in_deg"), F.col("pilot"))
    most = graph.n * targets.count() if graph.wide else 0
    rough = rows_checked(pilot.select("source", "node", "pilot")) if pilot is not None else None

    def with_pilot(df: DataFrame) -> DataFrame:
        return df.withColumn("pilot", F.lit(None).cast("double")) if uniform_rule or rough is None else df.join(rough, ["source", "node"], "left")

    for _ in range(0, max_rounds, CHAIN):
        for _ in range(CHAIN):
            act = with_pilot(state).withColumn("act", over)
            met = _spread(graph.streamed(act, most), graph.reverse_lists, "at", ["to", "to_deg", "to_in"])
            state = (
                met.select(
                    "source", "target", F.coalesce("to", "node").alias("node"), F.when(stays, F.col("in_deg")).otherwise(F.col("to_in")).alias("in_deg"),
                    F.when(stays, F.when(F.col("act"), 0.0).otherwise(F.col("residue"))).otherwise((1 - alpha) * F.col("residue") / F.col("to_deg")).alias("residue"),
                    F.when(stays, F.col("reserve") + F.when(F.col("act"), alpha * F.col("residue")).otherwise(0.0)).otherwise(0.0).alias("reserve"),
                    F.when(stays & F.col("act"), F.col("in_deg")).otherwise(0).alias("work"),
                )
                .groupBy("source", "target", "node")
                .agg(F.max("in_deg").alias("in_deg"), F.sum("residue").alias("residue"), F.sum("reserve").alias("reserve"), F.sum("work").alias("work"))
            )
        state, seen = cut_with(with_pilot(state), "reverse", work=F.sum("work"), over=F.sum(over.cast("long")))
        if log is not None:
            log.append({"phase": "reverse", "edge_visits": seen["work"] or 0})
        state = state.select("source", "target", "node", "in_deg", "residue", "reserve")
        if not seen["over"]:
            return state
    raise RuntimeError(f"residues above the threshold after {max_rounds} rounds")


def reverse_push(graph: Graph, targets: DataFrame, alpha: float, r_max: float, log: list | None = None) -> DataFrame:
    """(target, node, residue, reserve) with one threshold; needs no source."""
    out = grouped_reverse_push(graph, targets.select(F.lit(0).cast("long").alias("source"), "target"), alpha, r_max, rule="flat", log=log)
    return out.select("target", "node", "residue", "reserve")


def by_node(reverse: DataFrame) -> DataFrame:
    """The reverse lists laid out by node, for joins with walks and forward residues."""
    return reverse.repartition("node")
