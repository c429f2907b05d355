"""Adaptive top-k with a precision guarantee.

A pilot (shallow forward push and walks) gives rough scores. Then, round by
round, reverse pushes from the nodes still open, a deeper forward push and
more walks narrow the bounds, and nodes are accepted or rejected by them. A
source is done once the wanted share of its k places is certain, no node is
open, or the bounds of all open nodes are below a quarter of the least gap.

While most nodes are open, reverse pushes from all of them would cost far
more than the graph has edges; then the pilot is extended instead: a forward
threshold a quarter as large, and more walks (``gate``).

Every bound is the tighter of two: an empirical Bernstein interval, and the
interval that the pushes alone prove. Nodes that nothing has touched share
one row with a count.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bounds import half_width
from ..params import PprParams, loop_schedule, pilot_schedule, rounds_for
from ..plans.state import cut
from ..sources.graphs import Graph
from . import estimate, local
from .candidates import update_candidates
from .exact import power_iteration
from .meet import left_by_push, met
from .parts import on_lists
from .push import forward_push, grouped_reverse_push
from .walks import start_nodes, walk


def _bounds(est: DataFrame, graph: Graph, p: PprParams, extra_rounds: int) -> DataFrame:
    """est with beta, lower and upper; the failure chance is split over added rounds."""
    exponent = p.fail_exponent + (math.log(extra_rounds) / math.log(max(graph.n, 2)) if extra_rounds > 1 else 0.0)
    s2 = F.col("s2") if p.spread == "raw" else F.greatest(F.col("s2") - F.col("mean") * F.col("mean"), F.lit(0.0))
    beta = F.when(F.col("r_sum") > 0, half_width(s2, F.col("n_walks"), F.col("r_sum"), F.col("r_top"), graph.n, p.walk_kind, p.alpha, exponent, p.range_mode)).otherwise(0.0)
    out = est.withColumn("beta", beta).withColumn("lower", F.greatest(F.lit(0.0), F.col("est") - F.col("beta"))).withColumn("upper", F.least(F.lit(1.0), F.col("est") + F.col("beta")))
    if p.use_envelope:
        # Scores out of a node sum to one, so the walk part is at most r_sum times the largest residue.
        top = F.col("base") + F.col("r_sum") * F.col("r_top")
        out = out.withColumn("lower", F.greatest("lower", "base")).withColumn("upper", F.least("upper", top)).withColumn("beta", F.least("beta", (F.col("upper") - F.col("lower")) / 2))
    return out


def _untouched(est: DataFrame, nodes: DataFrame, n_open: DataFrame) -> DataFrame:
    """One row a source for the open nodes without an estimate of their own."""
    seen = est.groupBy("source").agg(F.count("*").alias("seen"), F.first("r_sum").alias("r_sum"), F.first("n_walks").alias("n_walks"))
    rest = seen.join(n_open, "source").withColumn("mult", F.col("n_open") - F.col("seen")).filter("mult > 0")
    zero = F.lit(0.0)
    return rest.select("source", F.lit(None).cast("long").alias("target"), zero.alias("base"), zero.alias("mean"), zero.alias("s2"), zero.alias("est"), F.lit(1.0).alias("r_top"), "r_sum", "n_walks", "mult")


_ANSWER = "source long, rank int, node long, score double, lower double, upper double, certified boolean"
_HISTORY = "source long, step int, open long, accepted long, walks long, forward long, reverse long, steps long, r_sum double, beta double, backward boolean"


def _on_lists(graph: Graph, sources: DataFrame, k: int, rho: float, p: PprParams, exclude_source: bool, history: bool, tasks: int | None = None, beyond=None) -> DataFrame:
    """One run a source, spread over the workers, on neighbour lists that they hold."""

    def run(g, ids):
        for s in ids:
            a = local.precise_topk(g, s, k, rho, p, exclude_source)
            if history:
                yield pd.DataFrame([{"source": s} | h for h in a.history])
            else:
                yield pd.DataFrame({"source": s, "rank": np.arange(1, len(a.node) + 1), "node": g.nodes[a.node], "score": a.score, "lower": a.lower, "upper": a.upper, "certified": a.certified})
                rest = g.elsewhere(k - len(a.node))
                if len(rest):  # ties at 0, so none is certain
                    yield pd.DataFrame({"source": s, "rank": np.arange(len(a.node) + 1, len(a.node) + len(rest) + 1), "node": rest, "score": 0.0, "lower": 0.0, "upper": 0.0, "certified": False})

    return on_lists(graph, sources, run, _HISTORY if history else _ANSWER, beyond, tasks, whole=True)


def rounds_of(graph: Graph, sources: DataFrame, k: int, rho: float = 1.0, params: PprParams | None = None) -> DataFrame:
    """A row for each round of each source: open and accepted nodes, and the work so far."""
    return _on_lists(graph, sources, k, rho, params or PprParams(), False, True)


def would_stop(bounds: DataFrame, gap: DataFrame) -> DataFrame:
    """(source, stops): if all open nodes' half-widths are a quarter of the gap or less. ``bounds``: source, beta; ``gap``: source, gap."""
    return bounds.groupBy("source").agg(F.max("beta").alias("beta")).join(gap, "source").select("source", (F.col("beta") <= F.col("gap") / 4).alias("stops"))


def precise_topk(graph: Graph, sources: DataFrame, k: int, rho: float = 1.0, params: PprParams | None = None, log: list | None = None, exclude_source: bool = False, engine: str = "auto") -> DataFrame:
    """(source, rank, node, score, lower, upper, certified): k nodes a source, of which rho * k are right with high probability.

    ``engine``: ``lists`` runs each source on neighbour lists that a task holds,
    of the graph or of what the source reaches; ``join`` takes all sources
    together, by joins, for any size; ``auto`` chooses.
    """
    p = params or PprParams()
    if p.walk_kind == "visit":
        raise ValueError("a visit walk's score has no bound, so it certifies nothing")
    if engine != "join":
        by_joins = lambda left: precise_topk(graph, left, k, rho, params, log, exclude_source, "join")
        return _on_lists(graph, sources, k, rho, p, exclude_source, False, beyond=by_joins if engine == "auto" else None)
    n, m = graph.n, graph.m
    k = min(k, n - int(exclude_source))
    need = math.ceil(rho * k)
    spark = sources.sparkSession
    log = log if log is not None else []
    active = cut(sources.select("source"), "active")
    settled: list[DataFrame] = []  # rows of nodes accepted in earlier rounds
    counts = {r[0]: {"n_in": 0, "n_open": n} for r in active.collect()}
    opened: DataFrame | None = None  # explicit open nodes; None: all but the accepted
    accepted = active.select("source", F.lit(None).cast("long").alias("node")).limit(0)
    out_rows: list[DataFrame] = []
    forward, loop_no, step = None, 0, 0
    r_f = pilot_schedule(m, n)["r_max_forward"] if p.use_forward else 1e18
    pilot_walks = pilot_schedule(m, n)["n_walks"]
    pilot: DataFrame | None = None
    while counts:
        open_most = max(c["n_open"] for c in counts.values())
        wide = opened is None or (p.gate == "budget" and open_most * math.sqrt(m) > p.reverse_budget * m)
        reverse_on = p.use_reverse and step > 0 and not (wide and p.gate == "budget") and opened is not None
        if step == 0 or not reverse_on:
            r_f = r_f if step == 0 else r_f / 4
            walks_of = {s: max(p.least_walks, int(p.walk_factor * pilot_walks * min(1.0, 4.0 ** (step - 3)))) for s in counts}
        else:
            plan = {s: loop_schedule(m, n, c["n_open"], loop_no, p.growth) for s, c in counts.items()}
            r_f = min(r_f, min(x["r_max_forward"] for x in plan.values())) if p.use_forward else r_f
            walks_of = {s: max(p.least_walks, int(p.walk_factor * x["n_walks"])) for s, x in plan.items()}
        # Sources whose reverse pushes would cost more than all rounds of the iteration take those instead, and are done with this round.
        rounds = rounds_for(p.alpha, p.gap_min)
        fallen = [s for s, c in counts.items() if p.fallback == "power" and step > 0 and c["n_open"] * math.sqrt(m) * p.growth**loop_no > m * rounds]
        live, est, reverse = active.filter(~F.col("source").isin(fallen)), None, None
        if len(fallen) < len(counts):
            n_walks = spark.createDataFrame([(s, int(w)) for s, w in walks_of.items() if s not in fallen], "source long, n_walks long")
            forward = forward_push(graph, live, p.alpha, r_f, state=None if forward is None else forward.join(live, "source", "left_semi"), log=log)
            if reverse_on:
                r_b = loop_schedule(m, n, 1, loop_no, p.growth)["r_max_reverse"]
                reverse = grouped_reverse_push(graph, opened.join(live, "source", "left_semi").select("source", F.col("node").alias("target")), p.alpha, r_b, pilot, p.push_rule, log=log)
                loop_no += 1
            starts = start_nodes(forward, n_walks, p.seed * 1009 + step, "alias" if graph.listed else "cdf")
            trail = walk(graph, starts, p.alpha, p.walk_kind, p.seed * 1009 + step, log=log)
            est = estimate.combine(forward, reverse, estimate.walk_moments(trail, reverse), n_walks).withColumn("mult", F.lit(1).cast("long"))
        if fallen:
            exact = power_iteration(graph, active.filter(F.col("source").isin(fallen)), p.alpha, rounds)
            zero, score = F.lit(0.0), F.col("score")
            exact = exact.select("source", F.col("node").alias("target"), score.alias("base"), zero.alias("mean"), zero.alias("s2"), score.alias("est"), zero.alias("r_top"), zero.alias("r_sum"), F.lit(1).cast("long").alias("n_walks"), F.lit(1).cast("long").alias("mult"))
            est = exact if est is None else est.unionByName(exact)
            log.append({"phase": "power", "edge_visits": m * rounds * len(fallen)})
        gone = accepted.select("source", F.col("node").alias("target"))
        est = est.join(gone, ["source", "target"], "left_anti")
        if exclude_source:
            est = est.filter("source <> target")
        if opened is not None:
            est = est.join(opened.select("source", F.col("node").alias("target")), ["source", "target"], "left_semi")
        est = cut(est, "estimates")
        if step == 0:
            pilot = cut(est.select("source", F.col("target").alias("node"), F.col("est").alias("pilot")).filter("pilot > 0"), "pilot")
        now = spark.createDataFrame([(s, c["n_in"], c["n_open"] - int(exclude_source and step == 0)) for s, c in counts.items()], "source long, n_in long, n_open long")
        rows = est.unionByName(_untouched(est, graph.nodes, now.select("source", "n_open")))
        rows = _bounds(rows, graph, p, p.max_rounds if p.gate == "budget" else 1)
        if fallen:  # what no round has sent on yet is at most the least gap
            over = F.col("source").isin(fallen)
            rows = rows.withColumn("upper", F.when(over, F.col("est") + p.gap_min).otherwise(F.col("upper"))).withColumn("beta", F.when(over, p.gap_min / 8).otherwise(F.col("beta")))
        rows = rows.join(now.select("source", "n_in"), "source")
        judged = cut(update_candidates(rows, k), "judged")
        new_in = judged.filter("status = 'IN' and target is not null")
        stats = judged.groupBy("source").agg(
            F.sum(F.when(F.col("status") == "IN", F.col("mult")).otherwise(0)).alias("n_in"), F.sum(F.when(F.col("status") == "OPEN", F.col("mult")).otherwise(0)).alias("n_open"),
            F.max(F.when(F.col("status") == "OPEN", F.col("beta")).otherwise(0.0)).alias("beta"), F.max((F.col("target").isNull() & (F.col("status") != "OUT")).cast("int")).alias("has_rest"),
        ).collect()
        step += 1
        settled.append(new_in.select("source", F.col("target").alias("node"), "est", "lower", "upper"))
        accepted = accepted.unionByName(new_in.select("source", F.col("target").alias("node")))
        finished, rest = [], False
        for r in stats:
            c = counts[r["source"]]
            c["n_in"] += r["n_in"]
            c["n_open"] = r["n_open"]
            log.append({"phase": "round", "source": r["source"], "step": step, "open": r["n_open"], "accepted": c["n_in"], "r_walks": walks_of[r["source"]], "reverse": reverse is not None})
            if c["n_in"] >= need or not r["n_open"] or r["beta"] <= p.gap_min / 4 or r["source"] in fallen or step >= p.max_rounds:
                finished.append(r["source"])
            rest = rest or bool(r["has_rest"])
        still = judged.filter("status = 'OPEN'")
        if finished:
            over = F.col("source").isin(finished)
            ins = None
            for x in settled:
                part = x.filter(over)
                ins = part if ins is None else ins.unionByName(part)
            rows = ins.withColumn("certified", F.lit(True)).unionByName(still.filter(over & F.col("target").isNotNull()).select("source", F.col("target").alias("node"), "est", "lower", "upper").withColumn("certified", F.lit(False)))
            order = Window.partitionBy("source").orderBy(F.desc("certified"), F.desc(F.round("est", 12)), "node")
            rows = rows.withColumn("place", F.row_number().over(order)).filter(F.col("place") <= k)
            by_score = Window.partitionBy("source").orderBy(F.desc(F.round("est", 12)), "node")
            out_rows.append(cut(rows.select("source", F.row_number().over(by_score).cast("int").alias("rank"), "node", F.col("est").alias("score"), "lower", "upper", "certified"), "answer"))
            for s in finished:
                counts.pop(s)
        if counts:
            active = cut(active.filter(F.col("source").isin(list(counts))), "active")
            explicit = still.filter("target is not null").select("source", F.col("target").alias("node")).join(active, "source", "left_semi")
            if rest:
                opened = None
            else:
                opened = cut(explicit, "open")
    answer = out_rows[0]
    for x in out_rows[1:]:
        answer = answer.unionByName(x)
    return answer


def explain_phases(graph: Graph, sources: DataFrame, params: PprParams, r_f: float, r_b: float, n_walks: int) -> DataFrame:
    """(source, target, reserve_part, reverse_part, walk_part, est): what each of the three phases contributes."""
    p = params
    forward = (left_by_push if graph.sent else forward_push)(graph, sources, p.alpha, r_f)
    targets = sources.crossJoin(graph.nodes.select(F.col("node").alias("target")))
    counts = sources.select("source", F.lit(n_walks).cast("long").alias("n_walks"))
    trail = walk(graph, start_nodes(forward, counts, p.seed), p.alpha, p.walk_kind, p.seed)
    banked = forward.select("source", F.col("node").alias("target"), F.col("reserve").alias("reserve_part"))
    none = F.lit(0.0)
    if graph.sent:  # what the walks and the forward residues bring to each node meets all targets' states where they are made
        brought = trail.groupBy("source", "node").agg((F.sum("weight") / n_walks).alias("x"))
        got = met(graph, graph.nodes.select(F.col("node").alias("target")), p.alpha, r_b, brought, forward.filter("residue > 0").select("source", "node", F.col("residue").alias("x")))
        parts = targets.join(banked, ["source", "target"], "left").join(got, ["source", "target"], "left").join(estimate.r_sums(forward), "source")
        parts = parts.select("source", "target", F.coalesce("reserve_part", none).alias("reserve_part"), F.coalesce("of_reserve", none).alias("reverse_part"), (F.col("r_sum") * F.coalesce("of_residue", none)).alias("walk_part"))
        return parts.withColumn("est", F.col("reserve_part") + F.col("reverse_part") + F.col("walk_part"))
    reverse = grouped_reverse_push(graph, targets, p.alpha, r_b, None, "flat")
    est = estimate.combine(forward, reverse, estimate.walk_moments(trail, reverse), counts)
    return est.join(banked, ["source", "target"], "left").select("source", "target", F.coalesce("reserve_part", none).alias("reserve_part"), (F.col("base") - F.coalesce("reserve_part", none)).alias("reverse_part"), (F.col("r_sum") * F.col("mean")).alias("walk_part"), "est")
