"""Queries on neighbour lists against those by joins, exact scores and counting."""

from __future__ import annotations

import math
import random
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from ripplerank.baselines import bidirectional as bd
from ripplerank.baselines import block_solver as bs
from ripplerank.baselines import local_bounds as lb
from ripplerank.functions import bounds, rng
from ripplerank.operators import adaptive, candidates, estimate, exact, local, push, walks
from ripplerank.params import PprParams, loop_schedule, pilot_schedule, required_walks, walk_budget
from ripplerank.sources.graphs import from_edges


def lists(edges):
    nodes = np.unique(np.array(edges).ravel())
    e = np.unique(np.searchsorted(nodes, np.array(edges)), axis=0)
    return local.Lists(nodes, e[:, 0], e[:, 1])


def some_edges(n=60, seed=4, directed=True):
    rnd = random.Random(seed)
    e = {(i, rnd.choice([0, 1, 2, rnd.randrange(n)])) for i in range(n) for _ in range(5)} | {(i, (i + 1) % n) for i in range(n)}
    return sorted(e if directed else {p for a, b in e if a != b for p in ((a, b), (b, a))})


def test_hash_equals_the_engine(spark):
    a, b = np.array([0, 1, -5, 2**62, 7]), np.array([3, -1, 0, 9, -(2**63)])
    df = spark.createDataFrame([(int(x), int(y)) for x, y in zip(a, b)], "a long, b long")
    got = [r[0] for r in df.select(F.xxhash64(F.lit(11).cast("long"), "a", "b")).collect()]
    assert got == rng.hash_array(11, a, b).view(np.int64).tolist()
    u = [r[0] for r in df.select(rng.uniform(42, "stop", F.col("a"), F.col("b"), 3, mode="xx")).collect()]
    assert u == rng.uniform_array(42, rng.STOP, a, b, 3).tolist()


def test_pushes_equal_those_by_joins(spark):
    edges = some_edges()
    g, graph = lists(edges), from_edges(spark.createDataFrame(edges, "src long, dst long"), True)
    src = spark.createDataFrame([(5,)], "source long")
    residue, reserve = np.zeros(g.n), np.zeros(g.n)
    residue[g.place(5)] = 1
    g.forward(residue, reserve, 0.2, 0.003)
    rows = {r["node"]: (r["residue"], r["reserve"]) for r in push.forward_push(graph, src, 0.2, 0.003).collect()}
    assert all(np.allclose(rows.get(int(x), (0, 0)), (residue[i], reserve[i])) for i, x in enumerate(g.nodes))
    targets, pilot = np.array([0, 3, 9]), np.linspace(0, 0.1, g.n)
    limit = 0.01 * np.sqrt(g.in_deg / np.where(pilot > 0, pilot, 1 / g.n))
    res, bank, _ = g.reverse(targets, 0.2, limit)
    p = spark.createDataFrame([(5, int(x), float(y)) for x, y in zip(g.nodes, pilot)], "source long, node long, pilot double")
    t = spark.createDataFrame([(5, int(g.nodes[i])) for i in targets], "source long, target long")
    state = push.grouped_reverse_push(graph, t, 0.2, 0.01, p)
    got = {(r["target"], r["node"]): (r["residue"], r["reserve"]) for r in state.collect()}
    for i, x in enumerate(targets):
        assert all(np.allclose(got.get((int(g.nodes[x]), int(v)), (0, 0)), (res[i, j], bank[i, j])) for j, v in enumerate(g.nodes))
    # A state taken up again with a lower threshold ends where a fresh one ends, within the threshold.
    again = push.forward_push(graph, src, 0.2, 0.0005, state=push.forward_push(graph, src, 0.2, 0.003))
    assert again.filter("residue > 0.0005 * deg + 1e-12").isEmpty() and abs(again.agg(F.sum(F.col("residue") + F.col("reserve"))).first()[0] - 1) < 1e-9


def test_three_phases_add_up():
    """Reserve + residues times reverse reserves + residues times what is left backwards is the score, for every target."""
    g = lists(some_edges())
    truth = {s: g.power(s, 0.2, 120) for s in range(g.n)}
    residue, reserve = np.zeros(g.n), np.zeros(g.n)
    residue[7] = 1
    g.forward(residue, reserve, 0.2, 0.01)
    res, bank, _ = g.reverse(np.arange(g.n), 0.2, 0.05 * np.sqrt(g.in_deg))
    for t in range(g.n):
        rest = sum(residue[u] * (truth[u] @ res[t]) for u in range(g.n))
        assert abs(reserve[t] + bank[t] @ residue + rest - truth[7][t]) < 1e-8


def test_moments_and_work_bounds():
    g = lists(some_edges())
    w, st, place, _ = g.walk(np.full(800, 3), np.full(800, 3), np.arange(800), 0.2, "discount", 1)
    x = local.weights("discount", 0.2, st)
    s1, s2 = local.pilot_moments(g, w, place, x)
    dense = np.zeros((800, g.n))
    np.add.at(dense, (w, place), x)
    assert np.allclose(s1, dense.sum(axis=0)) and np.allclose(s2, (dense**2).sum(axis=0))
    order = np.argsort(w, kind="stable")
    r1, r2 = local.reverse_moments(np.eye(g.n)[:9], w[order], place[order], x[order])
    assert np.allclose(r1, s1[:9]) and np.allclose(r2, s2[:9])
    assert dense.sum(axis=1).max() <= 1 + math.sqrt(0.8) + 1e-9
    residue, reserve = np.zeros(g.n), np.zeros(g.n)
    residue[0] = 1
    assert g.forward(residue, reserve, 0.2, 0.001) <= 1 / (0.2 * 0.001)


@pytest.mark.parametrize("change", [{}, {"gate": "off"}, {"walk_kind": "endpoint"}, {"push_rule": "flat"}, {"use_forward": False}, {"use_reverse": False}, {"use_envelope": False, "gate": "off"}, {"spread": "central"}, {"fixed_open": True, "gate": "off"}, {"fixpoint": True}, {"fallback": "power", "gate": "off"}])
def test_certified_nodes_are_right(change):
    """Whatever variant: certified nodes are among the first, and bounds hold the scores."""
    g, p = lists(some_edges(directed=False)), replace(PprParams(max_rounds=16), **change)
    for s in (0, 17, 33):
        truth = g.power(s, 0.2, 150)
        first = set(local.ranked(truth, g.nodes, 6).tolist())
        a = local.precise_topk(g, int(g.nodes[s]), 6, 1.0, p)
        assert len(a.node) == 6 and set(a.node[a.certified].tolist()) <= first
        assert ((a.lower <= truth[a.node] + 1e-9) & (truth[a.node] <= a.upper + 1e-9)).all()
        half = local.precise_topk(g, int(g.nodes[s]), 6, 0.5, p)
        assert len(first & set(half.node.tolist())) >= 3 and half.rounds <= a.rounds


def test_both_engines_certify_the_same_nodes(spark):
    edges = some_edges(40)
    graph = from_edges(spark.createDataFrame(edges, "src long, dst long"), True)
    src = spark.createDataFrame([(5,)], "source long")
    p = PprParams(growth=16.0, least_walks=3000)
    a, b = ({r["node"] for r in adaptive.precise_topk(graph, src, 4, 1.0, p, engine=e).filter("certified").collect()} for e in ("lists", "join"))
    assert a == b and len(a) == 4


def test_budget_and_visit_walks():
    g = lists(some_edges(directed=False))
    a = local.precise_topk(g, 0, 10, 1.0, PprParams(budget_edges=10))
    assert a.rounds == 1 and len(a.node) == 10
    with pytest.raises(ValueError, match="visit"):
        local.precise_topk(g, 0, 3, 1.0, PprParams(walk_kind="visit"))


def test_certificates_on_arrays(spark):
    rnd = random.Random(8)
    for _ in range(300):
        n, left = rnd.randint(1, 12), rnd.randint(0, 6)
        low = np.array([float(rnd.randint(0, 12)) for _ in range(n)])
        up = low + np.array([rnd.randint(0, 5) for _ in range(n)])
        inside, outside = local.certificates(low, up, left)
        for i in range(n):
            below, above = int((up < low[i]).sum()), int((low > up[i]).sum())
            want_in, want_out = left > 0 and below >= n - left, left <= 0 or above >= left
            assert inside[i] == want_in and (outside[i] and not inside[i]) == (want_out and not want_in)
        more_in, more_out = local.certificates(low, up, left, fixpoint=True)
        assert (more_in | ~inside).all() and (more_out | ~outside).all()


def test_starts_follow_the_residues(spark):
    """Draws by alias, by prefix sums, by rounding and on arrays have the law of the residues (chi-square)."""
    r = [0.4, 0.05, 0.0, 0.25, 0.2, 0.1]
    df = spark.createDataFrame([(1, 10 + i, x) for i, x in enumerate(r)], "source long, node long, residue double")
    counts = spark.createDataFrame([(1, 20000)], "source long, n_walks long")
    drawn = {how: {x["node"]: x["count"] for x in walks.start_nodes(df, counts, 3, how).groupBy("node").count().collect()} for how in ("alias", "cdf", "rounded")}
    g = lists([(10 + i, 10 + (i + 1) % 6) for i in range(6)])
    at, c = np.unique(g.starts(np.array(r), 20000, 3, 1), return_counts=True)
    drawn["lists"] = {10 + int(i): int(x) for i, x in zip(at, c)}
    for how, got in drawn.items():
        assert 12 not in got and abs(sum(got.values()) - 20000) <= 6
        assert sum((got.get(10 + i, 0) - 20000 * x) ** 2 / (20000 * x) for i, x in enumerate(r) if x) < 25, how


def test_baselines_reach_their_guarantee(spark):
    g = lists(some_edges(directed=False))
    index, hubs = local.walk_index(g), local.hub_index(g, 5, *bd.settings_of(g.n, g.m, 0.5, None, None))
    for s in (1, 20):
        truth = g.power(s, 0.2, 150)
        for score, _ in (local.push_walk(g, int(g.nodes[s])), local.push_walk(g, int(g.nodes[s]), index=index), local.bidirectional(g, int(g.nodes[s])), local.bidirectional(g, int(g.nodes[s]), index=hubs)):
            big = truth >= 1 / g.n
            assert (np.abs(score - truth)[big] <= 0.5 * truth[big]).all()


def test_bidirectional_by_joins(spark):
    edges = some_edges(30, directed=False)
    graph, g = from_edges(spark.createDataFrame(edges, "src long, dst long"), False), lists(edges)
    src = spark.createDataFrame([(4,)], "source long")
    truth = g.power(g.place(4), 0.2, 120)
    for index in (None, bd.build_hub_index(graph, 4)):
        got = {r["node"]: r["score"] for r in bd.bidirectional_topk(graph, src, 30, index=index).collect()}
        assert all(abs(got[int(g.nodes[i])] - t) <= 0.5 * t for i, t in enumerate(truth) if t >= 1 / 30)


def test_local_bounds_and_accelerated_are_exact(spark, monkeypatch):
    edges = some_edges(50, directed=False)
    g, graph = lists(edges), from_edges(spark.createDataFrame(edges, "src long, dst long"), False)
    for s in (0, 9, 30):
        first = local.ranked(g.power(s, 0.2, 150), g.nodes, 5)
        place, _, _, certified, _ = lb.run_on(g, int(g.nodes[s]), 5)
        assert certified and set(place.tolist()) == set(first.tolist())
        score, rounds, apart = g.accelerated(s, 0.2, 5)
        assert apart and rounds < 60 and set(local.ranked(score, g.nodes, 5).tolist()) == set(first.tolist())
    monkeypatch.setattr(type(graph), "listed", property(lambda self: False))
    rows = lb.local_bounds(graph, spark.createDataFrame([(int(g.nodes[9]),)], "source long"), 5).collect()
    assert {r["certified"] for r in rows} == {True} and {r["node"] for r in rows} == {int(g.nodes[i]) for i in local.ranked(g.power(9, 0.2, 150), g.nodes, 5)}


def test_block_solver_takes_hubs_by_degree(spark):
    edges = [(i, i % 4 + 100) for i in range(30)] + [(100, 101), (101, 102), (102, 103), (5, 6)]
    edges += [(b, a) for a, b in edges]
    graph, g = from_edges(spark.createDataFrame(edges, "src long, dst long"), False), lists(edges)
    got = {r["node"]: r["score"] for r in bs.block_solve(bs.build_block_index(graph, hub_share=0.12), spark.createDataFrame([(5,)], "source long")).collect()}
    assert max(abs(got.get(int(x), 0) - t) for x, t in zip(g.nodes, g.power(g.place(5), 0.2, 150))) < 1e-9
    with pytest.raises(ValueError, match="more hubs"):
        bs.build_block_index(graph, hub_share=0.01, most_block=2)


def test_schedules_and_widths(spark):
    size = math.sqrt(1000 * 50 * math.log(50))
    assert pilot_schedule(1000, 50) == {"n_walks": math.ceil(4 * size), "r_max_forward": 4 / size}
    a, b = loop_schedule(1000, 50, 5, 0), loop_schedule(1000, 50, 5, 3)
    assert a["n_walks"] == math.ceil(50 * math.log(50) / 5) and b["n_walks"] == 8 * a["n_walks"]
    assert a["r_max_reverse"] == 1 / math.sqrt(1000) == 8 * b["r_max_reverse"] and a["r_max_forward"] == 1 / 1000 == 8 * b["r_max_forward"]
    assert walk_budget(1000, 50) == pilot_schedule(1000, 50)["n_walks"] and required_walks(1000, 50, 0.5, 0.01, 0.1) == pytest.approx(1000 * 0.5 * 1e-4 * math.log(50) / 0.01)
    s2 = np.array([0.0, 0.01, 0.2])
    want = local.half_widths(s2, 500, 0.3, np.array([1.0, 0.5, 2.0]), 50, PprParams(), 3.0)
    df = spark.createDataFrame([(float(x), 500, 0.3, t) for x, t in zip(s2, (1.0, 0.5, 2.0))], "s2 double, n long, r double, t double")
    got = [r[0] for r in df.select(bounds.half_width(F.col("s2"), F.col("n"), F.col("r"), F.col("t"), 50, "discount", 0.2, 3, "observed")).collect()]
    assert np.allclose(got, want)


def test_would_stop(spark):
    b = spark.createDataFrame([(1, 0.1), (1, 0.02), (2, 0.02)], "source long, beta double")
    gap = spark.createDataFrame([(1, 0.1), (2, 0.1)], "source long, gap double")
    assert {r["source"]: r["stops"] for r in adaptive.would_stop(b, gap).collect()} == {1: False, 2: True}


def test_estimate_is_unbiased(spark):
    """Means of the three-phase estimate over seeds meet the scores."""
    g = lists(some_edges(20))
    truth, sums = g.power(2, 0.2, 150), np.zeros(20)
    for seed in range(40):
        a = local.precise_topk(g, 2, 20, 1.0, PprParams(seed=seed, max_rounds=2, use_envelope=False, gate="off", least_walks=200))
        sums[a.node] += a.score
    assert np.abs(sums / 40 - truth).max() < 0.003


def test_counting_candidates_left(spark):
    c = spark.createDataFrame([(1, None, 0.0, 0.05, 50, 0), (1, 7, 0.2, 0.3, 1, 0), (1, 8, 0.1, 0.25, 1, 0)], "source long, target long, lower double, upper double, mult long, n_in int")
    assert {r["target"]: r["status"] for r in candidates.update_candidates(c, 2).collect()} == {None: "OUT", 7: "IN", 8: "IN"}
    assert estimate.r_sums(spark.createDataFrame([(1, 0.5), (1, 0.25)], "source long, residue double")).first()["r_sum"] == 0.75
    assert exact.rounds_for(0.2, 1e-10) == 104


def test_walks_of_a_round_are_bounded_and_the_answer_is_right(monkeypatch):
    """Close scores ask for ever more walks: few are on their way at a time, and pushes go deeper instead of more walks."""
    g = lists(some_edges(200, 5))
    most, many = [], local.Lists.walk

    def walk(self, at, *rest, **more):
        most.append(len(at))
        return many(self, at, *rest, **more)

    monkeypatch.setattr(local.Lists, "walk", walk)
    monkeypatch.setattr(local, "WALKS", 500)
    for s in (3, 50, 120):
        a, truth = local.precise_topk(g, s, 16), g.power(g.place(s), 0.2, 150)
        assert set(a.node.tolist()) == set(local.ranked(truth, g.nodes, 16).tolist()) and a.certified.all()
        assert (a.lower <= truth[a.node] + 1e-9).all() and (truth[a.node] <= a.upper + 1e-9).all()
        assert max(h["walks"] for h in a.history[1:]) <= local.MOST_STEPS * g.m
    assert max(most) <= 500


def test_reverse_rounds_by_changed_cells_are_those_over_all_cells():
    """A narrow and a wide block of targets have the same states."""
    g = lists(some_edges(90, 8))
    limit = np.full(g.n, 1e-4)
    every = g.reverse(np.arange(g.n), 0.2, limit)
    for t in (0, 7, 88):
        one = g.reverse(np.array([t]), 0.2, limit)
        assert np.allclose(one[0][0], every[0][t], atol=1e-12) and np.allclose(one[1][0], every[1][t], atol=1e-12)
        assert (every[0][t] <= limit).all()


def test_neighbours_in_slices_are_those_of_all_cosines(spark, tmp_path, monkeypatch):
    """Few cosines at a time, equal vectors among them: ties go by id."""
    from ripplerank.sources import graphs

    rnd = np.random.default_rng(3)
    v = rnd.integers(-2, 3, (70, 3)).astype(float) + 0.25
    spark.createDataFrame([(i, [float(x) for x in v[i]]) for i in range(70)], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    s = np.round(u @ u.T, 9)
    want = {(i, j) for i in range(70) for j in sorted((j for j in range(70) if j != i), key=lambda j: (-s[i, j], j))[:4]}
    monkeypatch.setattr(graphs, "NEAR_CELLS", 100)
    got = graphs.neighbour_pairs(spark, str(tmp_path), 4, 32)
    assert {(r.src, r.dst) for r in got.collect()} == want


def test_lists_of_a_table_are_its_edges(spark):
    edges = some_edges(80, 2)
    g = from_edges(spark.createDataFrame([(a * 7, b * 7) for a, b in edges], "src long, dst long"), True)
    x = g.small_lists.value
    assert {(int(x.nodes[a]), int(x.nodes[b])) for a, b in zip(x.src, x.dst, strict=True)} == {(r.src, r.dst) for r in g.edges.collect()}
    assert x.src.dtype == x.dst.dtype == x.back.dtype == np.int32 and (np.diff(x.src) >= 0).all()
    assert sorted(zip(x.back.tolist(), np.repeat(np.arange(x.n), x.in_deg).tolist(), strict=True)) == sorted(zip(x.src.tolist(), x.dst.tolist(), strict=True))


@pytest.mark.parametrize("kind", ["discount", "visit"])
def test_trails_are_the_walks(monkeypatch, kind):
    """Walks by lengths drawn first have the draws, and the moments, of walks step by step."""
    edges = np.array(some_edges(60, 3))
    g = local.Lists(np.arange(60) * 7, edges[:, 0], edges[:, 1])
    p, at = PprParams(walk_kind=kind), np.arange(500) % 60
    w, step, place, taken = g.walk(at, np.full(500, 14), np.arange(900, 1400), 0.2, kind, 5)
    want = np.sort(w << 40 | step.astype(np.int64) << 32 | place)
    got, steps = g.trails(at, 14, 900, 0.2, kind, 5, False)
    by_node, _ = g.trails(at, 14, 900, 0.2, kind, 5, True)
    assert (np.sort(got) == want).all() and steps == taken
    assert (np.sort(by_node) == np.sort(w << 40 | place << 8 | step)).all()
    residue = np.zeros(60)
    residue[[3, 17, 40]] = 0.2, 0.1, 0.4
    monkeypatch.setattr(local, "WALKS", 150)
    a, b = np.zeros(60), np.zeros(60)
    for lo in range(0, 400, 150):
        size = min(150, 400 - lo)
        w, step, place, _ = g.walk(g.starts(residue, size, 3, 14, lo), np.full(size, 14), np.arange(lo, lo + size), 0.2, kind, 3)
        x, y = local.pilot_moments(g, w, place, local.weights(kind, 0.2, step))
        a, b = a + x, b + y
    spent: list = []
    assert all(np.allclose(x, y, atol=1e-13) for x, y in zip(g.pilot(residue, 400, 14, p, 3, spent), (a, b), strict=True)) and len(spent) == 3
    assert sum(len(x[0]) for x in g.scored(residue, 400, 14, p, 3, [])) == sum(spent) + 400
