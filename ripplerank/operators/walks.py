"""Random walks as joins with numbered neighbours, and where they start.

All randomness is a hash of (seed, purpose, source, walk, step). A chain of
steps is one plan; with a small graph it has no exchange at all. Kinds:
``endpoint`` scores the node where a walk stops; ``visit`` scores alpha at
each visit of such a walk; ``discount`` stops less often, with chance
1 - sqrt(1 - alpha), and scores a visit at step i by alpha sqrt(1 - alpha)^i.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import uniform
from ..plans.state import cut_with
from ..sources.graphs import CHUNK, Graph

CHAIN = 5
#: Blocks of nodes whose prefix sums are taken apart.
BLOCKS = 1024
KINDS = ("endpoint", "discount", "visit")


def stop_chance(kind: str, alpha: float) -> float:
    return 1 - math.sqrt(1 - alpha) if kind == "discount" else alpha


def weight_at(kind: str, alpha: float, step: Column) -> Column:
    return alpha * F.pow(F.lit(math.sqrt(1 - alpha)), step) if kind == "discount" else F.lit(alpha if kind == "visit" else 1.0)


def numbered(counts: DataFrame, *keys: str, first: str = "walk_id") -> DataFrame:
    """A row for each walk number below n_walks, made in two levels so that no array grows with the number of walks."""
    block = 4096
    c = counts.filter("n_walks > 0").withColumn("_b", F.explode(F.sequence(F.lit(0), F.floor((F.col("n_walks") - 1) / block).cast("int"))))
    return c.select(*keys, "n_walks", F.explode(F.sequence(F.col("_b").cast("long") * block, F.least(F.col("n_walks").cast("long"), (F.col("_b").cast("long") + 1) * block) - 1)).alias(first))


def alias_table(residues: DataFrame) -> DataFrame:
    """(source, bin, bins, node, alias_node, prob): a draw takes one bin and one coin."""

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("node")
        p = pdf["residue"].to_numpy() / pdf["residue"].sum() * len(pdf)
        prob, other = np.ones(len(p)), np.arange(len(p))
        low, high = np.flatnonzero(p < 1).tolist(), np.flatnonzero(p >= 1).tolist()
        while low and high:
            a, b = low.pop(), high[-1]
            prob[a], other[a] = p[a], b
            p[b] -= 1 - p[a]
            if p[b] < 1:
                low.append(high.pop())
        node = pdf["node"].to_numpy()
        return pd.DataFrame({"source": pdf["source"], "bin": np.arange(len(p)), "bins": len(p), "node": node, "alias_node": node[other], "prob": prob})

    return residues.filter("residue > 0").select("source", "node", "residue").groupBy("source").applyInPandas(build, "source long, bin long, bins long, node long, alias_node long, prob double")


def start_nodes(residues: DataFrame, counts: DataFrame, seed: int, how: str = "alias", cells: int = 4096) -> DataFrame:
    """(source, walk_id, node): starts drawn by residue. ``counts`` is (source, n_walks).

    ``alias``: independent draws by equality join. ``cdf``: the same law by
    prefix sums, for supports too large for one task. ``rounded``: whole parts
    and a coin for the rest; unbiased but not independent, so never certified.
    """
    live = residues.filter("residue > 0").select("source", "node", "residue")
    if how == "rounded":
        total = live.groupBy("source").agg(F.sum("residue").alias("total"))
        share = live.join(total, "source").join(counts, "source").withColumn("x", F.col("n_walks") * F.col("residue") / F.col("total"))
        whole = (F.floor("x") + (uniform(seed, "round", F.col("source"), F.col("node"), mode="xx") < F.col("x") - F.floor("x")).cast("int")).cast("long")
        rows = numbered(share.select("source", "node", whole.alias("n_walks")), "source", "node", first="i")
        return rows.select("source", F.xxhash64("node", "i").alias("walk_id"), "node")
    draws = numbered(counts.select("source", "n_walks"), "source")
    if how == "alias":
        table = alias_table(live)
        bins = table.select("source", "bins").distinct()
        u = draws.join(bins, "source").withColumn("bin", F.floor(uniform(seed, "bin", F.col("source"), F.col("walk_id"), mode="xx") * F.col("bins")).cast("long")).drop("bins")
        coin = uniform(seed, "coin", F.col("source"), F.col("walk_id"), mode="xx") < F.col("prob")
        return u.join(table, ["source", "bin"]).select("source", "walk_id", F.when(coin, F.col("node")).otherwise(F.col("alias_node")).alias("node"))
    if how == "cdf":
        # Prefix sums within blocks of nodes, and over the blocks: no task has all of a source's nodes.
        live = live.withColumn("block", F.pmod(F.xxhash64("node"), F.lit(BLOCKS)))
        sums = live.groupBy("source", "block").agg(F.sum("residue").alias("mass"))
        over = Window.partitionBy("source").orderBy("block")
        sums = sums.select("source", "block", (F.sum("mass").over(over.rowsBetween(Window.unboundedPreceding, 0)) - F.col("mass")).alias("before"), F.sum("mass").over(Window.partitionBy("source")).alias("total"))
        inside = F.sum("residue").over(Window.partitionBy("source", "block").orderBy("node").rowsBetween(Window.unboundedPreceding, 0))
        cdf = live.withColumn("upto", inside).join(sums, ["source", "block"])
        lo, hi = (F.col("before") + F.col("upto") - F.col("residue")) / F.col("total"), (F.col("before") + F.col("upto")) / F.col("total")
        cdf = cdf.select("source", "node", lo.alias("lo"), hi.alias("hi"))
        cdf = cdf.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") * cells), F.least(F.floor(F.col("hi") * cells), F.lit(cells - 1)))))
        u = draws.withColumn("u", uniform(seed, "bin", F.col("source"), F.col("walk_id"), mode="xx")).withColumn("cell", F.floor(F.col("u") * cells))
        return u.join(cdf, ["source", "cell"]).filter("lo <= u and u < hi").select("source", "walk_id", "node")
    raise ValueError(how)


def at_source(sources: DataFrame, n_walks: int) -> DataFrame:
    """Walks that all start at their source."""
    return numbered(sources.select("source", F.lit(n_walks).cast("long").alias("n_walks")), "source").select("source", "walk_id", F.col("source").alias("node"))


def _walk_small(graph: Graph, starts: DataFrame, alpha: float, kind: str, seed: int, max_steps: int, mode: str) -> DataFrame:
    """Whole walks in one map over the starts, on neighbour lists that every worker holds. Draws equal those of the joins."""
    shared = graph.neighbours
    extra = [c for c in starts.columns if c not in ("source", "walk_id", "node")]
    kinds = dict(starts.dtypes)
    schema = "source long, walk_id long, step int, node long" + "".join(f", `{c}` {kinds[c]}" for c in extra)

    def run(frames):
        g = shared.value.whole
        for f in frames:
            source, name = f["source"].to_numpy(), f["walk_id"].to_numpy()
            of, step, place, _ = g.walk(np.searchsorted(g.nodes, f["node"].to_numpy()), source, name, alpha, kind, seed, max_steps, mode)
            yield pd.DataFrame({"source": source[of], "walk_id": name[of], "step": step, "node": g.nodes[place]} | {c: f[c].to_numpy()[of] for c in extra})

    spread = starts.repartition(starts.sparkSession.sparkContext.defaultParallelism, "source", "walk_id")
    return spread.mapInPandas(run, schema)


def _scored(done: DataFrame, alpha: float, kind: str, extra: list[str]) -> DataFrame:
    if "_path" in done.columns:
        done = done.select("source", "walk_id", *extra, F.posexplode("_path").alias("step", "node"))
    weight = F.lit(1.0) if kind == "endpoint" else weight_at(kind, alpha, F.col("step"))
    return done.select("source", "walk_id", "step", "node", weight.alias("weight"), *extra)


def walk(graph: Graph, starts: DataFrame, alpha: float, kind: str = "endpoint", seed: int = 42, max_steps: int = 240, log: list | None = None, engine: str = "auto", mode: str = "xx") -> DataFrame:
    """(source, walk_id, step, node, weight): the last node of each walk (``endpoint``) or all its nodes.

    Extra columns of ``starts`` are carried along. ``engine``: ``lists`` walks
    on neighbour lists sent to every worker, for graphs of at most
    ``MOST_HELD`` edges; ``join`` joins the walkers with the edges step by
    step, for any size; ``auto`` chooses. Both give the same walks. ``mode``
    names the hash of the draws. A walk still alive at ``max_steps`` counts as
    ended there; ``log`` tells how many were (0.8^240 of the endpoint kind).
    """
    if kind not in KINDS:
        raise ValueError(kind)
    if engine == "lists" or engine == "auto" and graph.sent:
        done, seen = cut_with(_walk_small(graph, starts, alpha, kind, seed, max_steps, mode), "walk", steps=F.sum(F.col("step") if kind == "endpoint" else (F.col("step") > 0).cast("long")), cut_off=F.sum((F.col("step") >= max_steps).cast("long")))
        if log is not None:
            log.append({"phase": "walk", "edge_visits": seen["steps"] or 0, "cut_off": seen["cut_off"] or 0})
        return _scored(done, alpha, kind, [c for c in starts.columns if c not in ("source", "walk_id", "node")])
    paths = kind != "endpoint"
    extra = [c for c in starts.columns if c not in ("source", "walk_id", "node")]
    deg = graph.nodes.select(F.col("node").alias("_n"), F.col("out_deg").alias("_deg"))
    live = starts.join(deg, F.col("node") == F.col("_n")).drop("_n").withColumn("_alive", F.lit(True)).withColumn("_step", F.lit(0))
    if paths:
        live = live.withColumn("_path", F.array("node"))
    stop, done, cut_off = stop_chance(kind, alpha), None, 0
    lists, most = graph.adjacency, 0
    if graph.wide:
        most = starts.count()
        near = graph.near(starts.select("node"))
        lists = near if near is not None else lists
    while True:
        adjacency = lists.select("src", F.col("chunk").alias("_chunk"), F.col("dst").alias("_to"), F.col("dst_deg").alias("_to_deg"))
        for _ in range(CHAIN):
            # A walker whose node's neighbours are not in the part of the graph waits. Draws are keyed by the step that it has come to, so they are the same.
            # As a column, the number also leaves the code of all steps alike, which is then compiled once.
            key = (F.col("source"), F.col("walk_id"), F.col("_step"))
            go = F.col("_alive") & (F.col("_step") < max_steps) & (uniform(seed, "stop", *key, mode=mode) >= stop)
            pick = F.when(go & (F.col("_deg") > 0), F.floor(uniform(seed, "slot", *key, mode=mode) * F.col("_deg")).cast("long"))
            place = F.pmod("_pick", F.lit(CHUNK)).cast("int")
            now = live.withColumn("_pick", pick)
            met = (graph.streamed(now, most) if lists is graph.adjacency else now).join(adjacency, (F.col("node") == F.col("src")) & (F.floor(F.col("_pick") / CHUNK) == F.col("_chunk")), "left")
            moved = met.withColumns({"_dst": F.get("_to", place), "_dd": F.get("_to_deg", place)})
            went = F.col("_dst").isNotNull()
            columns = ["source", "walk_id", F.coalesce("_dst", "node").alias("node"), *extra, F.coalesce("_dd", "_deg").alias("_deg"), F.col("_pick").isNotNull().alias("_alive"), (F.col("_pick").isNotNull() & ~went).alias("_waits"), (F.col("_step") + went.cast("int")).alias("_step")]
            if paths:
                columns.append(F.when(went, F.concat("_path", F.array("_dst"))).otherwise(F.col("_path")).alias("_path"))
            live = moved.select(*columns)
        live, seen = cut_with(live, "walk", alive=F.sum(F.col("_alive").cast("long")), waits=F.sum(F.col("_waits").cast("long")), cut_off=F.sum((~F.col("_alive") & (F.col("_step") >= max_steps)).cast("long")))
        ended = live.filter(~F.col("_alive"))
        done = ended if done is None else done.unionByName(ended)
        cut_off += seen["cut_off"] or 0
        if not seen["alive"]:
            break
        if seen["waits"]:
            near = graph.near(live.filter("_waits").select("node"))
            lists = near if near is not None else graph.adjacency
        live, most = live.filter("_alive"), seen["alive"]
    if log is not None:
        log.append({"phase": "walk", "edge_visits": done.agg(F.sum("_step")).first()[0] or 0, "cut_off": cut_off})
    return _scored(done.withColumnRenamed("_step", "step"), alpha, kind, extra)


def monte_carlo(graph: Graph, sources: DataFrame, n_walks: int, kind: str = "endpoint", alpha: float = 0.2, seed: int = 42, mode: str = "xx") -> DataFrame:
    """(source, node, score) from walks alone."""
    return walk(graph, at_source(sources, n_walks), alpha, kind, seed, mode=mode).groupBy("source", "node").agg((F.sum("weight") / n_walks).alias("score"))
