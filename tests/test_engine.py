"""Hand graphs, identities and certificates of the graph engine."""

from __future__ import annotations

import math
import random

import pytest
from pyspark.sql import functions as F

from ripplerank import queries
from ripplerank.baselines import block_solver as bs
from ripplerank.baselines import local_bounds as lb
from ripplerank.functions.bounds import log_failure
from ripplerank.operators import adaptive, candidates, exact, metrics, push, walks
from ripplerank.params import PprParams, rounds_for
from ripplerank.sources.graphs import from_edges


def graph(spark, edges, directed=True):
    return from_edges(spark.createDataFrame(edges, "src long, dst long"), directed)


def sources(spark, *nodes):
    return spark.createDataFrame([(n,) for n in nodes], "source long")


def scores(df):
    return {r["node"]: r["score"] for r in df.collect()}


@pytest.mark.parametrize(
    ("edges", "want"),
    [([(1, 2), (2, 1)], {1: 5 / 9, 2: 4 / 9}), ([(1, 2)], {1: 0.2, 2: 0.8}), ([(1, 1)], {1: 1.0}), ([(1, 2), (1, 3), (2, 1), (3, 1)], {1: 5 / 9, 2: 2 / 9, 3: 2 / 9})],
)
def test_hand_graphs(spark, edges, want):
    got = scores(exact.power_iteration(graph(spark, edges), sources(spark, 1), rounds=110))
    assert got.keys() == want.keys() and all(abs(got[n] - s) < 1e-9 for n, s in want.items())


def test_null_and_repeated_edges(spark):
    g = graph(spark, [(1, 2), (1, 2), (None, 3), (2, None), (2, 1)])
    assert (g.n, g.m) == (2, 2)


def test_rounds_for():
    assert rounds_for(0.2, 1e-10) == 104


RING = [(i, (i + j) % 20) for i in range(20) for j in (1, 2, 5)]


def test_forward_identity_and_threshold(spark):
    g = graph(spark, RING)
    state = push.forward_push(g, sources(spark, 0), 0.2, 0.005)
    rows = state.collect()
    assert abs(sum(r["residue"] + r["reserve"] for r in rows) - 1) < 1e-9
    assert all(r["residue"] <= 0.005 * r["deg"] + 1e-12 for r in rows)
    every = {(r["source"], r["node"]): r["score"] for r in exact.power_iteration(g, g.nodes.select(F.col("node").alias("source")), rounds=110).collect()}
    for t in range(20):
        got = sum(r["residue"] * every[r["node"], t] for r in rows) + sum(r["reserve"] for r in rows if r["node"] == t)
        assert abs(got - every[0, t]) < 1e-8


def test_reverse_identity(spark):
    g = graph(spark, [*RING, (3, 3)])
    rows = push.reverse_push(g, sources(spark, 3).withColumnRenamed("source", "target"), 0.2, 0.05).collect()
    every = {(r["source"], r["node"]): r["score"] for r in exact.power_iteration(g, g.nodes.select(F.col("node").alias("source")), rounds=110).collect()}
    for s in range(20):
        got = sum(every[s, r["node"]] * r["residue"] for r in rows) + sum(r["reserve"] for r in rows if r["node"] == s)
        assert abs(got - every[s, 3]) < 1e-8


def test_walk_engines_agree(spark):
    g, starts = graph(spark, RING), walks.at_source(sources(spark, 0, 7), 60)
    for kind in walks.KINDS:
        a, b = (sorted(map(tuple, walks.walk(g, starts, 0.2, kind, engine=e).select("source", "walk_id", "step", "node").collect())) for e in ("lists", "join"))
        assert a == b


def test_walks_are_unbiased(spark):
    g = graph(spark, RING)
    want = scores(exact.power_iteration(g, sources(spark, 0), rounds=110))
    for kind in walks.KINDS:
        got = scores(walks.monte_carlo(g, sources(spark, 0), 4000, kind))
        assert max(abs(got.get(n, 0) - s) for n, s in want.items()) < 5 * 0.5 / math.sqrt(4000)


def test_certificates_equal_counting(spark):
    rnd, rows = random.Random(1), []
    for s in range(40):
        for t in range(rnd.randint(1, 12)):
            a = rnd.randint(0, 12)
            rows.append((s, t, float(a), float(a + rnd.randint(0, 5)), 1, s % 3))
    c = spark.createDataFrame(rows, "source long, target long, lower double, upper double, mult long, n_in int")
    a, b = (sorted(map(tuple, x.select("source", "target", "status").collect())) for x in (candidates.update_candidates(c, 4), candidates.update_by_counting(c, 4)))
    assert a == b


def test_precise_topk(spark):
    rnd = random.Random(4)
    edges = [(i, rnd.choice([0, 1, 2, rnd.randrange(30)])) for i in range(30) for _ in range(4)]
    g = graph(spark, edges)
    src = sources(spark, 5)
    truth = exact.ranked(exact.power_iteration(g, src, rounds=110))
    got = adaptive.precise_topk(g, src, 4, 1.0, PprParams(growth=16.0, least_walks=3000))
    assert metrics.precision_at_k(got, truth, [4]).first()["precision"] == 1
    assert got.filter("certified").count() == 4


def test_metrics_of_the_truth(spark):
    g, src = graph(spark, RING), sources(spark, 0)
    truth = exact.ranked(exact.power_iteration(g, src, rounds=60))
    assert metrics.precision_at_k(truth, truth, [1, 4]).agg(F.min("precision")).first()[0] == 1
    assert abs(metrics.ndcg_at_k(truth, truth, [4]).first()["ndcg"] - 1) < 1e-12
    worst = truth.withColumn("rank", 21 - F.col("rank"))
    assert metrics.ndcg_at_k(worst, truth, [4]).first()["ndcg"] < 1


def test_solvers_agree(spark):
    edges = [(i, i % 5 + 100) for i in range(30)] + [(100, 101), (101, 102), (102, 103), (103, 104)]
    g, src = graph(spark, edges, directed=False), sources(spark, 3)
    want = scores(exact.power_iteration(g, src, rounds=120))
    hubs = g.nodes.filter("node >= 100")
    for got in (scores(bs.block_solve(bs.build_block_index(g, hubs=hubs), src)), scores(exact.accelerated_exact(g, src, rounds=45))):
        assert max(abs(got.get(n, 0) - s) for n, s in want.items()) < 1e-9
    with pytest.raises(ValueError, match="undirected"):
        lb.local_bounds(graph(spark, RING), src, 2)


def test_phases_cover_all_targets(spark):
    edges = [(i, (i + j) % 100) for i in range(100) for j in (1, 2, 5)]
    g, src = graph(spark, edges), sources(spark, 90)
    rows = adaptive.explain_phases(g, src, PprParams(), 0.001, 0.01, 500).collect()
    truth = scores(exact.power_iteration(g, src, rounds=110))
    assert len({r["target"] for r in rows}) == len(rows) and max(abs(truth.get(r["target"], 0) - r["est"]) for r in rows) < 0.01
    assert any(r["target"] >= 64 and r["reverse_part"] > 0 for r in rows) and all(abs(r["reserve_part"] + r["reverse_part"] + r["walk_part"] - r["est"]) < 1e-9 for r in rows)


def test_reach_of_all_suppliers(spark, tmp_path):
    pairs = [(1, 7), (30, 7), (30, 8), (31, 8), (40, 9), (40, 9), (None, 9)]
    spark.createDataFrame(pairs, "l_suppkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    got = {r["s"]: r["reach"] for r in queries.QUERIES["two_hop_reach"](spark, str(tmp_path)).collect() if r["s"] is not None}
    assert got == {1: 2, 30: 3, 31: 2, 40: 1}


def test_local_bounds_say_if_certain(spark):
    edges = [(i, i % 5 + 100) for i in range(30)] + [(100, 101), (101, 102), (102, 103), (103, 104)]
    g, src = graph(spark, edges, directed=False), sources(spark, 3)
    early, late = (lb.local_bounds(g, src, 2, most_rounds=r).collect() for r in (1, 8))
    assert {r["certified"] for r in early} == {False} and {r["certified"] for r in late} == {True}
    truth = exact.ranked(exact.power_iteration(g, src, rounds=110)).filter("rank <= 2").collect()
    assert {r["node"] for r in late} == {r["node"] for r in truth}


def test_failure_exponent():
    assert log_failure(100, 1000) > log_failure(100, 1000, 2) > 0
