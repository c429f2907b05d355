"""What holds at larger sizes, on small tables."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from ripplerank import queries
from ripplerank.baselines import bidirectional as bd
from ripplerank.baselines import local_bounds as lb
from ripplerank.operators import adaptive, blocks, exact, local, meet, parts, push, walks
from ripplerank.params import PprParams
from ripplerank.sources import graphs
from ripplerank.sources.graphs import from_edges
from tests.test_local import some_edges


@pytest.mark.parametrize("directed", [True, False])
def test_blocks_equal_joins(spark, monkeypatch, directed):
    """Few sources a step, few edges a block, few cells at a time; sources without mass of their own."""
    g = from_edges(spark.createDataFrame([(a * 5, b * 5) for a, b in some_edges(70, 6, directed)], "src long, dst long"), directed)
    src = spark.createDataFrame([(0,), (35,), (100,)], "source long")
    start = spark.createDataFrame([(0, 5, 0.5), (0, 10, 0.25), (35, 35, 1.0), (100, 0, 0.1)], "source long, node long, mass double")
    runs = [lambda: exact.power_iteration(g, src, rounds=9), lambda: exact.power_iteration(g, src, rounds=9, start=start), lambda: exact.accelerated_exact(g, src, rounds=9)]
    runs = runs[:2] if directed else runs

    def of(run):
        return {(r.source, r.node): r.score for r in run().collect() if abs(r.score) > 1e-15}

    want = [of(r) for r in runs]
    for name, value in {"FROM_EDGES": 10, "BLOCK": 60, "MOST_NUMBERS": 150, "CELLS": 8}.items():
        monkeypatch.setattr(blocks, name, value)
    for r, w in zip(runs, want, strict=True):
        got = of(r)
        assert got.keys() == w.keys() and np.allclose([got[k] for k in w], list(w.values()), atol=1e-14)


def test_large_orders_are_not_broadcast(spark, monkeypatch):
    def plan():
        return queries.QUERIES["join_broadcast"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()

    assert "broadcast" in plan()
    monkeypatch.setattr(queries, "MOST_BROADCAST", 100)
    assert "broadcast" not in plan()


def test_base_has_pairs_whose_pushes_meet(spark, tmp_path):
    """Two pairs of users that never follow each other: no pair across them."""
    rows = [(i, f"2024-01-01 00:00:{i:02d}", 1 + i % 2 if i < 20 else 11 + i % 2, "view", 1.0, "{}") for i in range(40)]
    e = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    e.coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    import duckdb

    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    want = {(int(a), int(b)): c for a, b, c in con.sql(queries.ORACLES["three_phase_base"]).fetchall()}
    got = {(r.source, r.target): r.base for r in queries.QUERIES["three_phase_base"](spark, str(tmp_path)).collect()}
    assert got == pytest.approx(want) and 0 < len(want) < 4


def _copies(spark, directed, sizes=(40, 40, 12, 130)):
    """Graphs side by side, numbered apart: of 40 nodes twice, of fewer, and one of too many edges."""
    edges = [(1000 * i + a, 1000 * i + b) for i, n in enumerate(sizes) for a, b in some_edges(n, 5, directed)]
    return from_edges(spark.createDataFrame(edges, "src long, dst long"), directed)


@pytest.fixture
def small_limits(monkeypatch):
    for where, name, value in ((graphs, "MOST_LISTED", 420), (blocks, "FROM_EDGES", 420), (blocks, "BLOCK", 200), (blocks, "CELLS", 64)):
        monkeypatch.setattr(where, name, value)


@pytest.mark.parametrize("directed", [True, False])
def test_large_graphs_go_by_what_a_source_reaches(spark, monkeypatch, small_limits, directed):
    """Edges are not joined with degrees, and no step goes over the whole graph, but for the source that reaches too much."""
    g, small = _copies(spark, directed), (0, 3, 1005, 2001)
    assert not g.listed and g.nodes.filter("node >= 3000").agg(F.sum("out_deg")).first()[0] > (0 if directed else 420)
    whole = {s: g.nodes.sparkSession.createDataFrame([(s,)], "source long") for s in (*small, 3002)}
    with monkeypatch.context() as m:
        m.setattr(graphs, "MOST_LISTED", 10**6)
        lists = g.small_lists.value
    want = {s: {int(n): x for n, x in zip(lists.nodes, lists.power(lists.place(s), 0.2, 30), strict=True) if x > 0} for s in whole}
    with monkeypatch.context() as m:
        m.setattr(blocks, "power", None)
        got: dict = {}
        for r in exact.power_iteration(g, spark.createDataFrame([(s,) for s in small], "source long"), rounds=30).collect():
            got.setdefault(r.source, {})[r.node] = r.score
        assert set(got) == set(small) and all(got[s] == pytest.approx(want[s], abs=1e-15) for s in small)
        assert "edges" not in g.__dict__
    every = {(r.source, r.node): r.score for r in exact.power_iteration(g, spark.createDataFrame([(0,), (3002,)], "source long"), rounds=30).collect()}
    assert every == pytest.approx({(s, n): x for s in (0, 3002) for n, x in want[s].items()}, abs=1e-14)


def test_topk_on_what_a_source_reaches(spark, monkeypatch, small_limits):
    """Without joins; a part of fewer than k nodes is filled with the least ids elsewhere, at score 0."""
    g, src = _copies(spark, False), spark.createDataFrame([(0,), (1005,), (2001,)], "source long")
    truth = {s: [] for s in (0, 1005, 2001)}
    for r in exact.ranked(exact.power_iteration(g, src, rounds=110)).orderBy("source", "rank").collect():
        truth[r.source].append(r.node)
    assert len(truth[2001]) == 12
    monkeypatch.setattr(exact, "accelerated_exact", None)
    monkeypatch.setattr(adaptive, "forward_push", None)
    monkeypatch.setattr(lb, "_by_joins", None)
    for run in (lambda k: exact.accelerated_topk(g, src, k), lambda k: adaptive.precise_topk(g, src, k), lambda k: lb.local_bounds(g, src, k)):
        got = {s: {r.node for r in run(3).filter(F.col("source") == s).collect()} for s in (0, 1005)}
        assert got == {s: set(truth[s][:3]) for s in got}
    for run in (lambda: exact.accelerated_topk(g, src, 15), lambda: adaptive.precise_topk(g, src, 15)):
        rows = run().filter("source = 2001").orderBy("rank").collect()
        assert {r.node for r in rows[:12]} == set(truth[2001]) and [(r.rank, r.node, r.score) for r in rows[12:]] == [(13, 0, 0.0), (14, 1, 0.0), (15, 2, 0.0)]


def test_cells_of_reverse_pushes(monkeypatch):
    """Some targets at a time, cells that are touched only: what whole rows have."""
    edges = np.array(some_edges(60, 3))
    g = local.Lists(np.arange(60) * 7, edges[:, 0], edges[:, 1])
    targets, limit = np.array([5, 0, 33, 59, 2, 41]), 0.01 * (1 + np.arange(60) % 3)
    residue, reserve, work = g.reverse(targets, 0.2, limit)
    monkeypatch.setattr(local, "CELLS", 90)
    got, seen, visited = np.zeros((2, 60, 60)), [], 0
    for t, row, node, a, b, more in g.reverse_some(targets, 0.2, limit):
        got[0][t[row], node], got[1][t[row], node] = a, b
        visited += more
        seen.append(t)
    assert len(seen) > 1 and (np.concatenate(seen) == targets).all() and visited == work
    assert np.allclose(got[0][targets], residue, atol=1e-15) and np.allclose(got[1][targets], reserve, atol=1e-15)


def _few(spark):
    g = from_edges(spark.createDataFrame([(a * 3, b * 3) for a, b in some_edges(25, 8)], "src long, dst long"), True)
    return g, spark.createDataFrame([(0,), (12,)], "source long")


def test_walks_meet_reverse_pushes_on_lists(spark, monkeypatch):
    """All sources at once as each alone; no state of a target is written, and both engines agree."""
    (g, src), other = _few(spark), _few(spark)[0]
    lists = g.small_lists.value
    for index in (None, local.hub_index(lists, 4, *bd.settings(g, 0.5, None, None))):
        got = {(r.source, r.node): r.score for r in meet.bidirectional(g, src, index=index).collect()}
        want = {(s, int(n)): x for s in (0, 12) for n, x in zip(lists.nodes, local.bidirectional(lists, s, index=index)[0], strict=True) if x > 0}
        assert got == pytest.approx(want, abs=1e-14)
    index = bd.build_hub_index(g, 4, walks=50)
    with monkeypatch.context() as m:
        m.setattr(bd, "reverse_push", None)
        log: list = []
        a = [bd.bidirectional_topk(g, src, 6, log=log).collect(), bd.bidirectional_topk(g, src, 6, index=index).collect()]
    assert any(x["phase"] == "reverse" and x["edge_visits"] > 0 for x in log)
    monkeypatch.setattr(graphs, "MOST_LISTED", 1)
    b = [bd.bidirectional_topk(other, src, 6).collect(), bd.bidirectional_topk(other, src, 6, index=index).collect()]
    for x, y in zip(a, b, strict=True):
        assert {(r.source, r.rank): (r.node, pytest.approx(r.score)) for r in x} == {(r.source, r.rank): (r.node, r.score) for r in y}


def test_phases_on_lists_equal_joins(spark, monkeypatch):
    (g, src), other = _few(spark), _few(spark)[0]
    with monkeypatch.context() as m:
        m.setattr(adaptive, "grouped_reverse_push", None)
        a = sorted(map(tuple, adaptive.explain_phases(g, src, PprParams(), 0.01, 0.05, 40).collect()))
    monkeypatch.setattr(graphs, "MOST_LISTED", 1)
    b = sorted(map(tuple, adaptive.explain_phases(other, src, PprParams(), 0.01, 0.05, 40).collect()))
    assert len(a) == 50 and np.allclose(a, b, atol=1e-12)


def test_touched_cells_serve_the_adaptive_method(monkeypatch):
    """Bases, ranges and moments of walks by touched cells, and the answer, are those of whole rows."""
    edges = np.array(some_edges(60, 3))
    g = local.Lists(np.arange(60) * 7, edges[:, 0], edges[:, 1])
    rnd, residue = np.random.default_rng(1), np.random.default_rng(2).random(60)
    w, place, x = np.sort(rnd.integers(0, 30, 200)), rnd.integers(0, 60, 200), rnd.random(200)
    targets, limit = np.arange(0, 60, 2), np.full(60, 0.02)
    monkeypatch.setattr(local, "CELLS", 300)

    def of(states):
        return [np.concatenate(c) for c in zip(*((met(residue), top, *moments(w, place, x)) for _, met, top, moments, _ in states), strict=True)]

    assert len(list(local.cell_states(g, targets, 0.2, limit))) > 1
    for a, b in zip(of(local.cell_states(g, targets, 0.2, limit)), of(local.row_states(g, targets, 0.2, limit, 7)), strict=True):
        assert np.allclose(a, b, atol=1e-13)
    p = PprParams(gate="off", use_forward=False, walk_factor=0.02, max_rounds=4)
    whole = local.precise_topk(g, 14, 5, 1.0, p)
    monkeypatch.setattr(local, "MOST_DENSE", 10)
    monkeypatch.setattr(local.Lists, "reverse", None)
    cells = local.precise_topk(g, 14, 5, 1.0, p)
    assert whole.reverse == cells.reverse > 0 and (whole.node == cells.node).all() and np.allclose(whole.lower, cells.lower, atol=1e-12) and np.allclose(whole.upper, cells.upper, atol=1e-12)


def _scores_of(rows):
    return {(r.source, r.node): r.score for r in rows.collect() if abs(r.score) > 1e-15}


@pytest.mark.parametrize("held", [True, False])
def test_first_of_what_a_source_reaches(spark, monkeypatch, small_limits, held):
    """Graphs sent in one direction need no blocks, whatever a source reaches; larger ones find what is reached once."""
    g = _copies(spark, False)
    src = spark.createDataFrame([(0,), (3,), (1005,), (3002,)] if held else [(0,), (3,), (1005,)], "source long")
    with monkeypatch.context() as m:
        m.setattr(graphs, "MOST_LISTED", 10**6)
        lists = g.small_lists.value
    want = {}
    for s in [r.source for r in src.collect()]:
        x = lists.power(lists.place(s), 0.2, 60)
        want[s] = [(int(lists.nodes[i]), pytest.approx(x[i], abs=1e-13)) for i in local.ranked(x, lists.nodes, 4)]
    calls = []
    monkeypatch.setattr(graphs, "MOST_HELD", 10**6 if held else 0)
    monkeypatch.setattr(parts, "reached", None if held else lambda *a, real=parts.reached: calls.append(1) or real(*a))
    monkeypatch.setattr(blocks, "Blocks", None if held else blocks.Blocks)
    for name in ("power", "chebyshev"):
        monkeypatch.setattr(blocks, name, None)
    monkeypatch.setattr(lb, "_by_joins", None)
    got: dict = {}
    for r in exact.first_scores(g, src, 4, 60).orderBy("source", "rank").collect():
        got.setdefault(r.source, []).append((r.node, r.score))
    assert got == want
    for run in (exact.accelerated_topk, lb.local_bounds, adaptive.precise_topk):
        assert {(r.source, r.node) for r in run(g, src, 4).collect()} == {(s, n) for s, x in want.items() for n, _ in x}
    assert len(calls) == (0 if held else 1) and "edges" not in g.__dict__


def test_part_of_neighbours_equals_lists(spark, monkeypatch):
    """Directed and undirected: what a source reaches, with edges in and out."""
    for directed in (True, False):
        g = _copies(spark, directed, (15, 30))
        lists, n = g.small_lists.value, g.held.value
        part = n.part(1004)
        x, y = lists.power(lists.place(1004), 0.2, 30), part.power(part.place(1004), 0.2, 30)
        at = np.searchsorted(lists.nodes, part.nodes)
        assert np.allclose(x[at], y, atol=1e-15) and (np.delete(x, at) == 0).all() and 0 < part.n < lists.n
        assert part.m == len(part.dst) == len(part.back) and (part.in_deg.sum(), part.out_deg.sum()) == (part.m, part.m)


def test_a_task_with_all_blocks_equals_steps(spark, monkeypatch):
    """All rounds of some sources in one task, two sources at a time; no step is a job."""
    g = from_edges(spark.createDataFrame([(a * 5, b * 5) for a, b in some_edges(70, 6, False)], "src long, dst long"), False)
    src = spark.createDataFrame([(5 * i,) for i in range(19)], "source long")
    for name, value in {"FROM_EDGES": 10, "BLOCK": 60, "CELLS": 8, "MOST_WHOLE": 0, "MOST_ALONE": 140}.items():
        monkeypatch.setattr(blocks, name, value)
    runs = [lambda: blocks.power(g, src, 0.2, 9), lambda: blocks.chebyshev(g, src, 0.2, 9)]
    want = [_scores_of(r()) for r in runs]
    monkeypatch.setattr(blocks, "MOST_WHOLE", 10**6)
    monkeypatch.setattr(blocks.Blocks, "send", None)
    for run, w in zip(runs, want, strict=True):
        got = _scores_of(run())
        assert len({s for s, _ in got}) == 19 and got == pytest.approx(w, abs=1e-15)


def test_degrees_are_counted_in_parts(spark, monkeypatch):
    """Repeated edges, both ways, loops and nulls; ids far apart; few ends at a time."""
    monkeypatch.setattr(graphs, "ENDS", 8)
    edges = [(a * 10**14 - 7, b * 10**14 - 7) for a, b in some_edges(30, 4, False)]
    g = from_edges(spark.createDataFrame([*edges, *edges[:9], (5, 5), (None, 3), (edges[0][1], edges[0][0])], "src long, dst long"), False)
    want: dict = {}
    for a, b in {(min(e), max(e)) for e in edges if e[0] != e[1]}:
        want[a], want[b] = want.get(a, 0) + 1, want.get(b, 0) + 1
    assert {r.node: (r.out_deg, r.in_deg) for r in g.nodes.collect()} == {n: (x, x) for n, x in want.items()}
    assert g.m == sum(want.values()) == g.pairs.count()
    none = from_edges(spark.createDataFrame([(5, 5)], "src long, dst long"), False)
    assert none.m == none.n == 0


def test_lists_too_large_to_broadcast(spark, monkeypatch):
    """Joins send lists to all workers only if they are small where they are hashed, whatever their files; walkers then go on a part that grows, or on all lists."""
    pairs = spark.createDataFrame([(i, (i + 1) % 40) for i in range(40)] + [(i, (i + 7) % 40) for i in range(0, 40, 2)], "src long, dst long")
    src = spark.createDataFrame([(0,), (7,)], "source long")

    def rows(df):
        return sorted(tuple(round(x, 12) if isinstance(x, float) else x for x in r) for r in df.collect())

    small = from_edges(pairs, True)
    pushed = rows(push.forward_push(small, src, 0.2, 0.05).filter("residue + reserve > 0"))
    walked = rows(walks.walk(small, walks.at_source(src, 20), 0.2, "discount", 5, 10, engine="lists"))
    assert not small.wide and "hint" in small.adjacency._jdf.queryExecution().logical().toString().lower()
    monkeypatch.setattr(graphs, "CHUNK", 1)
    monkeypatch.setattr(walks, "CHUNK", 1)
    for most, grows in ((9000, True), (0, False)):
        monkeypatch.setattr(graphs, "MOST_BROADCAST", most)
        g = from_edges(pairs, True)
        assert g.wide and "hint" not in g.adjacency._jdf.queryExecution().logical().toString().lower()
        assert rows(walks.walk(g, walks.at_source(src, 20), 0.2, "discount", 5, 10, engine="join")) == walked
        assert (g.extra["near_nodes"] is not None) == grows
    assert rows(push.forward_push(g, src, 0.2, 0.05).filter("residue + reserve > 0")) == pushed


@pytest.mark.parametrize("directed", [True, False])
def test_reverse_pushes_where_neighbours_are_sent_one_way(spark, monkeypatch, directed):
    """A graph beyond MOST_LISTED, also one of which a source reaches a part only: no joins, and the rows of the lists."""
    edges = [(a * 3, b * 3) for a, b in some_edges(25, 4, directed)] + [(100, 103), (103, 106), (106, 100)]
    a, b = (from_edges(spark.createDataFrame(edges, "src long, dst long"), directed) for _ in range(2))
    src = spark.createDataFrame([(0,), (12,), (103,)], "source long")

    def rows(g):
        hubs = local.hub_index(g.neighbours.value.whole, 4, *bd.settings(g, 0.5, None, None))
        met = [meet.bidirectional(g, src, index=i) for i in (None, hubs)]
        found = [bd.bidirectional_topk(g, src, 6, index=i) for i in (None, bd.build_hub_index(g, 4, walks=50))]
        return [sorted(map(tuple, x.collect())) for x in (*met, *found, adaptive.explain_phases(g, src, PprParams(), 0.01, 0.05, 40))]

    want = rows(a)
    monkeypatch.setattr(graphs, "MOST_LISTED", 1)
    monkeypatch.setattr(bd, "reverse_push", None)
    monkeypatch.setattr(adaptive, "grouped_reverse_push", None)
    monkeypatch.setattr(adaptive, "forward_push", None)
    got = rows(b)
    assert all(len(x) for x in got) and all(len(x) == len(y) and np.allclose(x, y, atol=1e-12) for x, y in zip(got, want, strict=True))
    assert not {"small_lists", "edges", "adjacency"} & set(b.__dict__)
    lists = a.small_lists.value
    assert (lists.back == b.held.value.whole.back).all() and (lists.src == b.held.value.whole.src).all()


def test_exact_fallback_by_joins(spark, monkeypatch):
    """Sources that reach too much fall back to exact rounds, as on lists, instead of reverse pushes and more walks."""
    g = from_edges(spark.createDataFrame([(i, (i + 1) % 60) for i in range(60)], "src long, dst long"), True)
    src = spark.createDataFrame([(0,), (12,)], "source long")
    p = PprParams(alpha=0.9, fallback="power", gap_min=1e-3, max_rounds=3, least_walks=8, walk_factor=0.001, use_forward=False)
    monkeypatch.setattr(adaptive, "grouped_reverse_push", None)
    log: list = []
    got = adaptive.precise_topk(g, src, 3, 1.0, p, log, engine="join").collect()
    assert [x["edge_visits"] for x in log if x["phase"] == "power"] == [60 * 3 * 2]
    assert sorted((r.source, r.rank, r.node, round(r.score, 9), r.certified) for r in got) == [(s, i + 1, s + i, round(0.9 * 0.1**i, 9), True) for s in (0, 12) for i in range(3)]


@pytest.mark.parametrize("held", [True, False])
def test_a_source_is_run_on_what_it_reaches_at_every_size(spark, monkeypatch, small_limits, held):
    """A graph that is listed, one that is sent one way, and one that is not sent: the same rows and rounds."""
    src, p = spark.createDataFrame([(0,), (1005,)], "source long"), PprParams(fallback="power", max_rounds=4)

    def rows(g):
        return sorted(map(tuple, adaptive.precise_topk(g, src, 4, 1.0, p).collect())), sorted(map(tuple, adaptive.rounds_of(g, src, 4, 1.0, p).collect()))

    with monkeypatch.context() as m:
        m.setattr(graphs, "MOST_LISTED", 10**6)
        want = rows(_copies(spark, False))
    monkeypatch.setattr(graphs, "MOST_HELD", 10**6 if held else 0)
    for got, x in zip(rows(_copies(spark, False)), want, strict=True):
        assert len(got) == len(x) > 0 and all(a == pytest.approx(b, abs=1e-12) for a, b in zip(got, x, strict=True))


def test_sources_that_reach_too_much_take_lists_of_all_blocks(spark, monkeypatch, small_limits):
    """Local bounds and the adaptive method: no joins, some edges at a time, the rows of lists."""
    src, p = spark.createDataFrame([(3,), (3002,), (3050,)], "source long"), PprParams(max_rounds=6)

    def rows(g):
        return [sorted(map(tuple, x.collect())) for x in (lb.local_bounds(g, src, 4), adaptive.precise_topk(g, src, 4, 1.0, p))]

    with monkeypatch.context() as m:
        m.setattr(graphs, "MOST_LISTED", 10**6)
        want = rows(_copies(spark, False))
    monkeypatch.setattr(graphs, "MOST_HELD", 0)
    monkeypatch.setattr(lb, "_by_joins", None)
    monkeypatch.setattr(adaptive, "forward_push", None)
    for got, x in zip(rows(_copies(spark, False)), want, strict=True):
        assert len(got) == len(x) == 12 and all(a == pytest.approx(b, abs=1e-12) for a, b in zip(got, x, strict=True))


def test_some_edges_at_a_time(monkeypatch):
    """Pushes, gathers and sweeps over few edges at a time are those over all."""
    edges = np.array(some_edges(90, 5, False))
    edges = np.unique(np.concatenate([edges, edges[:, ::-1]]), axis=0)
    g = local.Lists(np.arange(90), edges[:, 0], edges[:, 1], None, True)

    def run():
        residue, reserve = np.zeros(90), np.zeros(90)
        residue[7] = 1.0
        work = g.forward(residue, reserve, 0.2, 1e-4)
        return [residue, reserve, g.gathered(np.arange(90) * 0.1), *lb.run_on(g, 7, 5)[1:3]], work

    want, work = run()
    assert g.m > 3 * 40
    for where in (local, lb):
        monkeypatch.setattr(where, "PASSED", 40)
    got, more = run()
    assert more == work and all(np.allclose(a, b, atol=1e-13) for a, b in zip(got, want, strict=True))
