"""Named queries over a directory of tables, and the SQL that many of them equal."""

from __future__ import annotations

import math
import time
import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as sql
from . import sqlsurface, workloads
from .baselines import bidirectional as bd
from .baselines import block_solver as bs
from .baselines import local_bounds as lb
from .baselines import push_walk as pw
from .functions import bounds
from .functions.rng import uniform, uniform_sql
from .operators import adaptive, blocks, candidates, estimate, exact, local, meet, metrics, push, walks
from .params import PprParams, loop_schedule, pilot_schedule, required_walks
from .plans.state import cut, file_bytes, folder, table_bytes
from .sources.graphs import BUILDERS, Graph, build, from_edges, load, pick_sources, read_edge_list, succession_pairs
from .streaming import edges as arriving

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
_graphs: dict[tuple, Graph] = {}

#: Settings of the run by joins, whose rounds cost some jobs each: few rounds with large steps, and many walks in each.
MOST_BROADCAST = 32 << 20
QUICK = PprParams(growth=16.0, least_walks=8000, reverse_budget=2.0)


def graph(spark: SparkSession, d: str, name: str) -> Graph:
    key = (id(spark), spark.sparkContext.applicationId, d, name)
    if key not in _graphs:
        _graphs[key] = build(spark, d, name)
    return _graphs[key]


def forget() -> None:
    """Lets go of cached graphs and scores."""
    _graphs.clear()


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def _rounded(df: DataFrame, *cols: str, digits: int = 8) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in cols})


def _rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


# --- graphs -----------------------------------------------------------------
for _name in ("purchase", "supply", "co_order", "succession", "links", "geography"):
    query(f"graph_{_name}", f"WITH {sql.graph_ctes(_name)} z AS (SELECT 1) SELECT node, out_deg, in_deg FROM nodes")(lambda s, d, n=_name: graph(s, d, n).nodes.select("node", F.col("out_deg").cast("long").alias("out_deg"), F.col("in_deg").cast("long").alias("in_deg")))
query("graph_neighbours")(lambda s, d: graph(s, d, "neighbours").edges.select("src", "dst"))
query("graph_links_with_back", f"SELECT DISTINCT src, dst FROM (SELECT src, dst FROM ({sql.PAIRS['links']}) UNION ALL SELECT dst, src FROM ({sql.PAIRS['links']}))")(lambda s, d: from_edges(BUILDERS["links"][0](s, d, True), True, name="links").edges.select("src", "dst"))


def _rounds_for(alpha: float, tol):
    """``rounds_for`` of a column of tolerances: here of a part, for all its lines together."""
    return F.greatest(F.lit(1), F.ceil(F.log(tol) / math.log(1 - alpha))).cast("long")


# --- exact scores -----------------------------------------------------------
def _truth(s, d, name, count, rounds=60):
    key = ("truth", s.sparkContext.applicationId, d, name, count, rounds)
    if key not in _graphs:
        g = graph(s, d, name)
        _graphs[key] = cut(exact.ranked(exact.power_iteration(g, pick_sources(g, count), rounds=rounds)), "truth")
    return _graphs[key]


def _scores(s, d, name, count):
    """Scores after 110 rounds, a source a row of a map: what answers are judged by."""
    key = ("scores", s.sparkContext.applicationId, d, name, count)
    if key not in _graphs:
        g = graph(s, d, name)
        run = exact.power_on_lists if g.m <= blocks.FROM_EDGES else exact.power_iteration
        _graphs[key] = cut(exact.ranked(run(g, pick_sources(g, count), rounds=workloads.TRUTH)), "scores")
    return _graphs[key]


for _name in ("purchase", "succession", "links", "geography", "supply"):
    query(f"power_iteration_{_name}", sql.with_truth(_name, 3, 40, "SELECT source, node, round(score, 8) AS score FROM r"))(lambda s, d, n=_name: _rounded(_truth(s, d, n, 3, 40).select("source", "node", "score"), "score"))
query("topk_exact", sql.with_truth("purchase", 8, 40, "SELECT source, rank::BIGINT AS rank, node, round(score, 8) AS score FROM r WHERE rank <= 16"))(lambda s, d: _rounded(exact.ranked(_truth(s, d, "purchase", 8, 40).drop("rank"), 16).select("source", F.col("rank").cast("long").alias("rank"), "node", "score"), "score"))
query("pair_query", sql.with_truth("succession", 3, 40, "SELECT source, node, round(score, 8) AS score FROM r WHERE node = 7"))(lambda s, d: _rounded(exact.pair(_truth(s, d, "succession", 3, 40), 7).select("source", "node", "score"), "score"))
query("rounds_for_tolerance", "SELECT l_partkey AS part, ceil(ln(1e-10 / count(*)) / ln(0.8))::BIGINT AS rounds FROM lineitem GROUP BY l_partkey")(lambda s, d: load(s, d, "lineitem").groupBy(F.col("l_partkey").alias("part")).agg(_rounds_for(0.2, F.lit(1e-10) / F.count("*")).alias("rounds")))
query("accelerated_exact", sql.with_truth("geography", 3, 110, "SELECT source, node, round(score, 7) AS score FROM r"))(lambda s, d: _rounded(exact.accelerated_exact(graph(s, d, "geography"), pick_sources(graph(s, d, "geography"), 3), rounds=40), "score", digits=7))
query("power_on_lists", sql.with_truth("succession", 20, 110, "SELECT source, node, round(score, 8) AS score FROM r"))(lambda s, d: _rounded(_scores(s, d, "succession", 20).select("source", "node", "score"), "score"))
query("accelerated_exact_purchase", sql.with_truth("purchase", 2, 90, "SELECT source, node, round(score, 7) AS score FROM r"))(lambda s, d: _rounded(exact.accelerated_exact(graph(s, d, "purchase"), pick_sources(graph(s, d, "purchase"), 2), rounds=40), "score", digits=7))


@query("block_solver", sql.with_truth("geography", 3, 110, "SELECT source, node, round(score, 7) AS score FROM r"))
def block_solver(s, d):
    g = graph(s, d, "geography")
    hubs = g.nodes.filter(F.pmod("node", F.lit(3)) != 0).select("node")  # nations and regions: what is left are single customers
    return _rounded(bs.block_solve(bs.build_block_index(g, hubs=hubs), pick_sources(g, 3)), "score", digits=7)


# --- pushes and walks -------------------------------------------------------
query("forward_push", sql.push_sql("succession", 3, 0.0001, 80))(lambda s, d: _rounded(push.forward_push(graph(s, d, "succession"), pick_sources(graph(s, d, "succession"), 3), 0.2, 0.0001).select("source", "node", "residue", "reserve"), "residue", "reserve", digits=9))
query("forward_push_sinks", sql.push_sql("links", 3, 0.001, 120))(lambda s, d: _rounded(push.forward_push(graph(s, d, "links"), pick_sources(graph(s, d, "links"), 3), 0.2, 0.001).select("source", "node", "residue", "reserve"), "residue", "reserve", digits=9))
query("reverse_push", sql.reverse_sql("succession", 2, 0.02, 80))(lambda s, d: _rounded(push.reverse_push(graph(s, d, "succession"), pick_sources(graph(s, d, "succession"), 2).withColumnRenamed("source", "target"), 0.2, 0.02), "residue", "reserve", digits=9))
for _kind in walks.KINDS:
    query(f"mc_{_kind}", sql.walk_sql("succession", 2, 1500, _kind))(lambda s, d, k=_kind: _rounded(walks.monte_carlo(graph(s, d, "succession"), pick_sources(graph(s, d, "succession"), 2), 1500, k, mode="md5"), "score", digits=9))
query("mc_endpoint_by_joins", sql.walk_sql("succession", 1, 300, "endpoint"))(lambda s, d: _rounded(walks.walk(graph(s, d, "succession"), walks.at_source(pick_sources(graph(s, d, "succession"), 1), 300), 0.2, engine="join", mode="md5").groupBy("source", "node").agg((F.sum("weight") / 300).alias("score")), "score", digits=9))


@query("forward_identity")
def forward_identity(s, d):
    """Largest gap between score and reserve + sum of residue times score of its node: zero but for rounding."""
    g = graph(s, d, "succession")
    src = pick_sources(g, 3)
    every = cut(exact.power_iteration(g, src, rounds=60), "all-scores")
    state = push.forward_push(g, src, 0.2, 0.001)
    # Scores are linear in where the mass starts, so one iteration from the residues is the sum over all their nodes.
    rest = cut(exact.power_iteration(g, src, rounds=60, start=state.filter("residue > 0").select("source", "node", F.col("residue").alias("mass"))), "rest").withColumnRenamed("score", "x")
    back = every.join(rest, ["source", "node"], "left").join(state.select("source", "node", "reserve"), ["source", "node"], "left")
    return back.agg(F.round(F.max(F.abs(F.col("score") - F.coalesce("x", F.lit(0.0)) - F.coalesce("reserve", F.lit(0.0)))), 5).alias("worst"), F.count("*").alias("pairs"))


query("start_nodes_cdf_and_rounded")(lambda s, d: _starts(s, d))


@query("alias_law", f"SELECT source, node, round(residue / sum(residue) OVER (PARTITION BY source), 6) AS share FROM ({sql.push_sql('succession', 3, 0.0005, 80)}) WHERE residue > 0")
def alias_law(s, d):
    """The chance of each node under the alias table: its own bins' coins and what other bins send it."""
    g = graph(s, d, "succession")
    t = walks.alias_table(push.forward_push(g, pick_sources(g, 3), 0.2, 0.0005))
    parts = t.select("source", "node", (F.col("prob") / F.col("bins")).alias("p")).unionByName(t.select("source", F.col("alias_node").alias("node"), ((1 - F.col("prob")) / F.col("bins")).alias("p")))
    return parts.groupBy("source", "node").agg(F.round(F.sum("p"), 6).alias("share"))


@query("walk_moments", sql.moments_sql("succession", 2, 400))
def walk_moments(s, d):
    """Sums over walks of a walk's score of each node and of its square."""
    g = graph(s, d, "succession")
    mo = estimate.walk_moments(walks.walk(g, walks.at_source(pick_sources(g, 2), 400), 0.2, "discount", mode="md5"), None)
    return _rounded(mo, "s1", "s2", digits=7)


@query("three_phase_base", f"""WITH f AS ({sql.push_sql("succession", 2, 0.001, 80)}), b AS ({sql.reverse_sql("succession", 2, 0.02, 80)}),
m AS (SELECT f.source, b.target, sum(f.residue * b.reserve) AS x FROM f JOIN b ON f.node = b.node GROUP BY f.source, b.target)
SELECT m.source, m.target, round(m.x + coalesce(f.reserve, 0), 6) AS base FROM m LEFT JOIN f ON f.source = m.source AND f.node = m.target""")
def three_phase_base(s, d):
    """What forward reserve and residues met with reverse reserves settle, without walks."""
    g = graph(s, d, "succession")
    src = pick_sources(g, 2)
    pairs = src.crossJoin(src.select(F.col("source").alias("target")))
    forward, reverse = push.forward_push(g, src, 0.2, 0.001), push.grouped_reverse_push(g, pairs, 0.2, 0.02, rule="flat")
    # Pairs whose pushes have come to no common node have nothing settled.
    met = reverse.join(forward.select("source", "node"), ["source", "node"]).select("source", "target").distinct()
    return _rounded(estimate.base(forward, reverse).join(met, ["source", "target"], "left_semi").select("source", "target", "base"), "base", digits=6)


@query("grouped_reverse_push", sql.grouped_reverse_sql("succession", 2, 0.02, 80, 600))
def grouped_reverse(s, d):
    """Reverse pushes with thresholds by in-degree and a pilot of walks."""
    g = graph(s, d, "succession")
    src = pick_sources(g, 2)
    pilot = cut(walks.monte_carlo(g, src, 600, "endpoint", mode="md5").withColumnRenamed("score", "pilot"), "pilot")
    return _rounded(push.grouped_reverse_push(g, src.withColumn("target", F.col("source")), 0.2, 0.02, pilot).select("source", "target", "node", "residue", "reserve"), "residue", "reserve", digits=9)


query("by_node_lists", f"SELECT node, count(*)::BIGINT AS targets, round(sum(residue), 6) AS residue FROM ({sql.reverse_sql('succession', 3, 0.02, 80)}) GROUP BY node")(lambda s, d: push.by_node(push.reverse_push(graph(s, d, "succession"), pick_sources(graph(s, d, "succession"), 3).withColumnRenamed("source", "target"), 0.2, 0.02)).groupBy("node").agg(F.count("*").alias("targets"), F.round(F.sum("residue"), 6).alias("residue")))


def _starts(s, d):
    g = graph(s, d, "succession")
    src = pick_sources(g, 2)
    f = push.forward_push(g, src, 0.2, 0.0005)
    c = src.withColumn("n_walks", F.lit(2000).cast("long"))
    out = None
    for how in ("alias", "cdf", "rounded"):
        x = walks.start_nodes(f, c, 42, how).groupBy("source").agg(F.count("*").alias("starts"), F.countDistinct("node").alias("nodes")).withColumn("how", F.lit(how))
        out = x if out is None else out.unionByName(x)
    return out


# --- bounds and candidates --------------------------------------------------
_B = """WITH g AS (SELECT l_partkey AS part, count(*) AS n, avg(l_discount * l_discount) AS s2, avg(l_discount) AS mean FROM lineitem GROUP BY l_partkey)
SELECT part, round(sqrt(2 * s2 * ln(3 / 0.01) / n) + 3 * 0.1 * ln(3 / 0.01) / n, 8) AS empirical,
       round(sqrt(2 * (s2 - mean * mean) * ln(2 / 0.01) / n) + 2 * 0.1 * ln(2 / 0.01) / (3 * n), 8) AS known, round(sqrt(3 * mean * ln(2 / 0.01) / n), 8) AS chernoff FROM g"""


@query("confidence_widths", _B)
def confidence_widths(s, d):
    g = load(s, d, "lineitem").groupBy(F.col("l_partkey").alias("part")).agg(F.count("*").alias("n"), F.avg(F.col("l_discount") * F.col("l_discount")).alias("s2"), F.avg("l_discount").alias("mean"))
    n = F.col("n")
    out = g.select("part", bounds.empirical_bernstein(F.col("s2"), n, F.lit(0.1), math.log(3 / 0.01)).alias("empirical"), bounds.bernstein(F.col("s2") - F.col("mean") * F.col("mean"), n, F.lit(0.1), 0.01).alias("known"), bounds.chernoff(F.col("mean"), n, 0.01).alias("chernoff"))
    return _rounded(out, "empirical", "known", "chernoff")


_C = """WITH c AS (SELECT c_nationkey::BIGINT AS source, c_custkey AS target, c_acctbal - c_custkey % 700 AS lower, c_acctbal + c_custkey % 700 AS upper FROM customer),
p AS (SELECT a.source, a.target, count(*) FILTER (b.upper < a.lower) AS below, count(*) FILTER (b.lower > a.upper) AS above, count(*) AS size FROM c a JOIN c b ON a.source = b.source GROUP BY a.source, a.target)
SELECT source, target, CASE WHEN below >= size - 10 THEN 'IN' WHEN above >= 10 THEN 'OUT' ELSE 'OPEN' END AS status FROM p"""


def _cands(s, d):
    c = load(s, d, "customer")
    w = (F.col("c_custkey") % 700).cast("double")
    return c.select(F.col("c_nationkey").cast("long").alias("source"), F.col("c_custkey").alias("target"), (F.col("c_acctbal") - w).alias("lower"), (F.col("c_acctbal") + w).alias("upper"), F.lit(1).cast("long").alias("mult"), F.lit(0).alias("n_in"))


query("certificates", _C)(lambda s, d: candidates.update_candidates(_cands(s, d), 10).select("source", "target", "status"))
query("certificates_by_counting", _C)(lambda s, d: candidates.update_by_counting(_cands(s, d), 10))
query("schedules", "WITH " + sql.graph_ctes("purchase") + """g AS (SELECT (SELECT count(*) FROM e)::DOUBLE AS m, (SELECT count(*) FROM nodes)::DOUBLE AS n, 100.0::DOUBLE AS c)
SELECT 'pilot_walks' AS name, ceil(4 * sqrt(m * n * ln(n))) AS value FROM g UNION ALL SELECT 'pilot_threshold', round(4 / sqrt(m * n * ln(n)), 12) FROM g
UNION ALL SELECT 'loop_walks', ceil(n * ln(n) / c) * 4 FROM g UNION ALL SELECT 'loop_reverse', round(1 / sqrt(m) / 4, 12) FROM g UNION ALL SELECT 'loop_forward', round(1 / m / 4, 12) FROM g
UNION ALL SELECT 'needed_walks', round(m * 0.1 * 1e-4 * 1e-4 * ln(n) / (1e-6 * 1e-6), 0) FROM g""")(lambda s, d: _schedules(s, graph(s, d, "purchase")))


def _schedules(s, g):
    """Walks and thresholds for the purchase graph, 100 open nodes and the third round."""
    a, b = pilot_schedule(g.m, g.n), loop_schedule(g.m, g.n, 100, 2)
    rows = [("pilot_walks", a["n_walks"]), ("pilot_threshold", round(a["r_max_forward"], 12)), ("loop_walks", b["n_walks"]), ("loop_reverse", round(b["r_max_reverse"], 12)), ("loop_forward", round(b["r_max_forward"], 12)), ("needed_walks", round(required_walks(g.m, g.n, 0.1, 1e-4, 1e-6), 0))]
    return _rows(s, [(n, float(v)) for n, v in rows], "name string, value double")


_H = """WITH g AS (SELECT l_partkey AS part, count(*)::DOUBLE AS n, avg(l_discount * l_discount) AS s2, max(l_discount) AS top FROM lineitem GROUP BY l_partkey),
w AS (SELECT part, n, s2, top, ln(3) + 3 * ln(1000) + 2 * ln(ln(greatest(n, 3))) AS p FROM g)
SELECT part, round(0.3 * (sqrt(2 * s2 * p / n) + 3 * top * (1 + sqrt(0.8)) * p / n), 7) AS observed, round(0.3 * (sqrt(2 * s2 * p / n) + 3 * p / n), 7) AS printed FROM w"""


@query("half_widths", _H)
def half_widths(s, d):
    """Widths of the walk part: range by the largest residue seen, and as printed."""
    g = load(s, d, "lineitem").groupBy(F.col("l_partkey").alias("part")).agg(F.count("*").alias("n"), F.avg(F.col("l_discount") * F.col("l_discount")).alias("s2"), F.max("l_discount").alias("top"))
    w = {mode: bounds.half_width(F.col("s2"), F.col("n"), F.lit(0.3), F.col("top"), 1000, "discount", 0.2, 3, mode) for mode in ("observed", "paper")}
    return _rounded(g.select("part", w["observed"].alias("observed"), w["paper"].alias("printed")), "observed", "printed", digits=7)


# --- the adaptive method and what it is compared with -------------------------
def _judge(s, d, name, count, k, method, result) -> DataFrame:
    truth = _truth(s, d, name, count)
    p, n = metrics.precision_at_k(result, truth, [k]), metrics.ndcg_at_k(result, truth, [k])
    return p.join(n, "k").select(F.lit(method).alias("method"), F.lit(name).alias("graph"), F.col("k").cast("int").alias("k"), F.round("precision", 6).alias("precision"), F.round("ndcg", 4).alias("ndcg"))


def precise(s, d, name="succession", count=1, k=8, rho=1.0, params=None, engine="auto", log=None):
    g = graph(s, d, name)
    return cut(adaptive.precise_topk(g, _sources(s, d, name, count), k, rho, params, log, engine=engine), "precise")


def _first(s, d, name, count, k) -> DataFrame:
    """The k first of ``_scores``, of which large tables need not be written and put in order."""
    if (key := ("first", s.sparkContext.applicationId, d, name, count, k)) not in _graphs:
        whole = _graphs.get(("scores", *key[1:5]))
        _graphs[key] = whole if whole is not None else cut(exact.first_scores(graph(s, d, name), _sources(s, d, name, count), k, workloads.TRUTH), "first")
    return _graphs[key]


def _sources(s, d, name, count) -> DataFrame:
    """``pick_sources``, once for an answer and what it is judged by."""
    if (key := ("sources", s.sparkContext.applicationId, d, name, count)) not in _graphs:
        _graphs[key] = pick_sources(graph(s, d, name), count)
    return _graphs[key]


def _clear(s, d, name, count, k, answer: DataFrame, least: str = "1e-9") -> DataFrame:
    """(source, node) of an answer, of sources whose k-th score is clear of the next: there is but one right answer."""
    t = _first(s, d, name, count, k + 1).filter(F.col("rank").isin(k, k + 1)).groupBy("source")
    at, after = F.max(F.when(F.col("rank") == k, F.col("score"))), F.coalesce(F.max(F.when(F.col("rank") == k + 1, F.col("score"))), F.lit(0.0))
    clear = t.agg(at.alias("kth"), (at - after).alias("gap")).filter(f"gap >= {least}").select("source")
    return answer.filter(F.col("rank") <= k).join(clear, "source", "left_semi").select("source", "node")


def _clear_sql(name, count, k, least: str = "1e-9") -> str:
    return sql.with_truth(name, count, workloads.TRUTH, f"SELECT r.source, r.node FROM r JOIN (SELECT source, max(CASE WHEN rank = {k} THEN score END) AS kth, max(CASE WHEN rank = {k} THEN score END) - coalesce(max(CASE WHEN rank = {k + 1} THEN score END), 0) AS gap FROM r GROUP BY source) g ON r.source = g.source WHERE gap >= {least} AND rank <= {k}")


#: The registered sets of answers: name, graph, sources, k and settings. All sources of a query are one job.
_PRECISE = {
    "precise_topk_exact": ("succession", 100, 16, PprParams()), "precise_topk_neighbours": ("neighbours", 100, 16, PprParams()), "precise_topk_purchase": ("purchase", 20, 16, PprParams()), "precise_topk_supply": ("supply", 10, 8, PprParams()),
    "precise_topk_printed_schedule": ("succession", 100, 16, PprParams(gate="off")), "precise_topk_endpoint_walks": ("succession", 40, 8, PprParams(walk_kind="endpoint")), "precise_topk_exact_fallback": ("succession", 40, 16, PprParams(fallback="power")),
}
for _name, (_graph, _count, _k, _params) in _PRECISE.items():
    query(_name, None if _graph == "neighbours" else _clear_sql(_graph, _count, _k))(lambda s, d, g=_graph, c=_count, k=_k, p=_params: _clear(s, d, g, c, k, precise(s, d, g, c, k, 1.0, p)))
query("precise_topk_by_joins", _clear_sql("succession", 2, 8))(lambda s, d: _clear(s, d, "succession", 2, 8, precise(s, d, "succession", 2, 8, 1.0, QUICK, "join")))
query("accelerated_topk", _clear_sql("purchase", 20, 16))(lambda s, d: _clear(s, d, "purchase", 20, 16, exact.accelerated_topk(graph(s, d, "purchase"), _sources(s, d, "purchase", 20), 16)))
query("local_bounds", _clear_sql("purchase", 20, 16, "1e-4 * kth"))(lambda s, d: _clear(s, d, "purchase", 20, 16, lb.local_bounds(graph(s, d, "purchase"), _sources(s, d, "purchase", 20), 16), "1e-4 * kth"))


@query("precise_topk_approximate", sql.with_truth("succession", 100, 2, "SELECT s.source, true AS reached FROM s"))
def precise_topk_approximate(s, d):
    """Whether at least 0.8 of the 16 returned are right, for each source."""
    first = _scores(s, d, "succession", 100).filter("rank <= 16").select("source", "node")
    hit = precise(s, d, "succession", 100, 16, 0.8).select("source", "node").join(first.withColumn("hit", F.lit(1)), ["source", "node"], "left")
    return hit.groupBy("source").agg((F.sum(F.coalesce("hit", F.lit(0))) >= 0.8 * 16).alias("reached"))


@query("precise_topk_ties")
def precise_topk_ties(s, d):
    """A star of equals: the tied ranks stay uncertified, and the query ends."""
    r = precise(s, d, "geography", 4, 40, 1.0, PprParams(max_rounds=14))
    return r.groupBy("certified").agg(F.count("*").alias("nodes"))


def _method(name):
    def run(s, d):
        g = graph(s, d, "succession")
        src = pick_sources(g, 2)
        k = 16
        got = {
            "push_walk": lambda: exact.ranked(pw.push_walk(g, src), k),
            "push_walk_indexed": lambda: exact.ranked(pw.push_walk(g, src, index=pw.build_walk_index(g)), k),
            "push_walk_topk": lambda: pw.push_walk_topk(g, src, k),
            "bidirectional": lambda: bd.bidirectional_topk(g, src, k),
            "bidirectional_hub": lambda: bd.bidirectional_topk(g, src, k, index=bd.build_hub_index(g, 20)),
        }[name]()
        return _judge(s, d, "succession", 2, k, name, cut(got, name))

    return run


for _m in ("push_walk", "push_walk_indexed", "push_walk_topk", "bidirectional", "bidirectional_hub"):
    query(_m)(_method(_m))


def _within(s, d, name, score: Callable) -> DataFrame:
    """Whether each source's scores of 1 / n and more are within half of themselves."""
    g = graph(s, d, "succession")
    shared, indexed = g.small_lists, workloads.build_index(g.small_lists.value, name)
    index = s.sparkContext.broadcast(indexed)

    def run(frames):
        g = shared.value
        for f in frames:
            for x in f["source"].tolist():
                truth, got = g.power(g.place(x), 0.2, workloads.TRUTH), score()(g, x, index.value)[0]
                big = truth >= 1 / g.n
                yield pd.DataFrame({"source": [x], "within": [bool((abs(got - truth)[big] <= 0.5 * truth[big]).all())]})

    return pick_sources(g, 100).mapInPandas(run, "source long, within boolean")


def _meets_within(s, d, name) -> DataFrame:
    """The same for walks that meet reverse pushes: those are made once for all sources, spread by target."""
    g = graph(s, d, "succession")
    index = workloads.build_index(g.neighbours.value.whole, name) if name == "bidirectional_hub" else None
    got = meet.bidirectional(g, pick_sources(g, 100), index=index).withColumnRenamed("score", "got")
    big = _scores(s, d, "succession", 100).filter(F.col("score") >= 1 / g.n).select("source", "node", "score")
    off = F.abs(F.coalesce("got", F.lit(0.0)) - F.col("score"))
    return big.join(got, ["source", "node"], "left").groupBy("source").agg(F.min(off <= 0.5 * F.col("score")).alias("within"))


_GUARANTEED = {"push_walk": lambda s, d, m: _within(s, d, m, workloads.pushes), "push_walk_indexed": lambda s, d, m: _within(s, d, m, workloads.pushes), "bidirectional": _meets_within, "bidirectional_hub": _meets_within}
for _m, _f in _GUARANTEED.items():
    query(f"{_m}_guarantee", sql.with_truth("succession", 100, 2, "SELECT s.source, true AS within FROM s"))(lambda s, d, m=_m, f=_f: f(s, d, m))


#: (method, family, exact, indexed, if it needs an edge back for every edge).
_METHODS = [
    ("precise_topk", "push and walk", True, False, False), ("local_bounds", "local update", True, False, True), ("accelerated_exact", "matrix", True, False, True), ("block_solver", "matrix", True, True, False), ("push_walk_indexed", "push and walk", False, True, False), ("push_walk", "push and walk", False, False, False),
    ("bidirectional_hub", "push and walk", False, True, False), ("bidirectional", "push and walk", False, False, False), ("power_iteration", "matrix", True, False, False), ("mc_endpoint", "walk", False, False, False), ("mc_discount", "walk", False, False, False), ("mc_visit", "walk", False, False, False),
]
_CATALOGUED = ("geography", "succession")
_K = "SELECT graph, method, family, exact, indexed FROM (" + " UNION ALL ".join(f"SELECT '{n}' AS graph, count(*) = 0 AS even FROM (WITH {sql.graph_ctes(n)} z AS (SELECT 1) SELECT src, dst FROM e WHERE src <> dst EXCEPT SELECT dst, src FROM e)" for n in _CATALOGUED) + ") g JOIN (VALUES " + ", ".join(str(m) for m in _METHODS) + ") t(method, family, exact, indexed, needs) ON even OR NOT needs"


@query("method_catalog", _K)
def method_catalog(s, d):
    """The methods that a graph's edges allow: some need an edge back for every edge."""
    methods, out = _rows(s, _METHODS, "method string, family string, exact boolean, indexed boolean, needs boolean"), None
    for name in _CATALOGUED:
        e = graph(s, d, name).edges
        even = e.filter("src <> dst").select("src", "dst").exceptAll(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).agg((F.count("*") == 0).alias("even"))
        x = methods.crossJoin(F.broadcast(even)).filter("even or not needs").select(F.lit(name).alias("graph"), "method", "family", "exact", "indexed")
        out = x if out is None else out.unionByName(x)
    return out


# --- measures ---------------------------------------------------------------
_G = "SELECT source, round(max(CASE WHEN rank = 16 THEN score END) - max(CASE WHEN rank = 17 THEN score END), 9) AS gap FROM r GROUP BY source"
query("score_gap", sql.with_truth("purchase", 8, 40, _G))(lambda s, d: _rounded(metrics.score_gap(_truth(s, d, "purchase", 8, 40), 16), "gap", digits=9))
query("power_law_band", sql.with_truth("purchase", 8, 40, "SELECT r.source, count(*)::BIGINT AS band FROM r JOIN (SELECT source, score AS mid FROM r WHERE rank = 16) k ON r.source = k.source WHERE r.score <= 4 * mid AND r.score >= mid / 4 GROUP BY r.source"))(lambda s, d: metrics.power_law_band(_truth(s, d, "purchase", 8, 40), 16))


def _mc(s, d, n=1500):
    g = graph(s, d, "succession")
    return exact.ranked(_rounded(walks.monte_carlo(g, pick_sources(g, 2), n, "endpoint", mode="md5"), "score", digits=9))


_MC = "WITH RECURSIVE " + sql.graph_ctes("succession") + sql.sources_cte(2) + sql.power_cte(60) + sql.ranked_cte() + ", mc AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY source ORDER BY round(score, 12) DESC, node) AS rank FROM (" + sql.walk_sql("succession", 2, 1500, "endpoint") + ")), ks AS (SELECT unnest([1, 2, 4, 8, 16, 32, 64]) AS k)\n"
_KS = [1, 2, 4, 8, 16, 32, 64]
query("precision_at_k", _MC + "SELECT k::INT AS k, round(sum(hit) / count(DISTINCT source) / k, 8) AS precision FROM (SELECT k, m.source, (t.rank <= k)::INT AS hit FROM ks JOIN mc m ON m.rank <= k LEFT JOIN r t ON t.source = m.source AND t.node = m.node) GROUP BY k")(lambda s, d: _rounded(metrics.precision_at_k(_mc(s, d), _truth(s, d, "succession", 2), _KS), "precision"))
query("ndcg_at_k", _MC + "SELECT k::INT AS k, round(avg(dcg / best), 8) AS ndcg FROM (SELECT k, t.source, sum((pow(2, t.score) - 1) / log2(t.rank + 1)) AS best FROM ks JOIN r t ON t.rank <= k GROUP BY k, t.source) b JOIN (SELECT k, m.source, sum((pow(2, coalesce(t.score, 0)) - 1) / log2(m.rank + 1)) AS dcg FROM ks JOIN mc m ON m.rank <= k LEFT JOIN r t ON t.source = m.source AND t.node = m.node GROUP BY k, m.source) a USING (k, source) GROUP BY k")(lambda s, d: _rounded(metrics.ndcg_at_k(_mc(s, d), _truth(s, d, "succession", 2), _KS), "ndcg"))
query("abs_error_by_rank", _MC + "SELECT t.rank::INT AS rank, round(avg(abs(coalesce(m.score, 0) - t.score)), 8) AS error FROM r t LEFT JOIN mc m ON m.source = t.source AND m.node = t.node WHERE t.rank <= 50 GROUP BY t.rank")(lambda s, d: _rounded(metrics.abs_error_by_rank(_mc(s, d), _truth(s, d, "succession", 2), 50), "error"))
query("rank_ratio", _MC + "SELECT m.source, round(min(coalesce(t.score, 0) / b.score), 8) AS ratio FROM mc m LEFT JOIN r t ON t.source = m.source AND t.node = m.node JOIN r b ON b.source = m.source AND b.rank = m.rank WHERE m.rank <= 16 GROUP BY m.source")(lambda s, d: _rounded(metrics.rank_ratio(_mc(s, d).filter("rank <= 16"), _truth(s, d, "succession", 2)), "ratio"))
query("answer_overlap", _MC + "SELECT source, round(sum(a * b) / count(*), 8) AS jaccard FROM (SELECT coalesce(m.source, t.source) AS source, (m.node IS NOT NULL)::INT AS a, (t.node IS NOT NULL)::INT AS b FROM (SELECT * FROM mc WHERE rank <= 16) m FULL JOIN (SELECT * FROM r WHERE rank <= 16) t ON m.source = t.source AND m.node = t.node) GROUP BY source")(lambda s, d: _rounded(metrics.overlap(_mc(s, d).filter("rank <= 16"), _truth(s, d, "succession", 2).filter("rank <= 16")), "jaccard"))


@query("bound_coverage", "WITH RECURSIVE " + sql.graph_ctes("succession") + sql.sources_cte(50) + "z AS (SELECT 1) SELECT 16 * count(*)::BIGINT AS covered, 16 * count(*)::BIGINT AS total FROM s")
def bound_coverage(s, d):
    """Intervals that hold the score: all of them, as misses are rarer than 1 / n."""
    r = precise(s, d, "succession", 50, 16)
    return metrics.coverage(r.select("source", "node", "lower", "upper"), _scores(s, d, "succession", 50))


@query("walk_variance")
def walk_variance(s, d):
    """Variance of one walk's score over the score, by kind of walk."""
    g = graph(s, d, "succession")
    src, out = pick_sources(g, 1), None
    for kind in walks.KINDS:
        v = metrics.walk_variance(walks.walk(g, walks.at_source(src, 3000), 0.2, kind), 3000)
        x = v.agg(F.round(F.avg(F.col("var") / F.col("mean")), 3).alias("ratio")).withColumn("kind", F.lit(kind))
        out = x if out is None else out.unionByName(x)
    return out


# --- workloads --------------------------------------------------------------
@query("x_work_and_candidates")
def work_and_candidates(s, d):
    """Rounds of exact queries: open and accepted nodes, residue, widths, and edge visits and steps so far."""
    g = graph(s, d, "succession")
    return adaptive.rounds_of(g, pick_sources(g, 20), 16)


def _most(g: Graph) -> int:
    return min(1024, g.n // 2)


def _grid(name: str, count: int, methods: dict, ks=None) -> Callable:
    def run(s, d):
        g = graph(s, d, name)
        return workloads.grid(g, pick_sources(g, count), methods, ks or workloads.powers(_most(g)))

    return run


for _name, _count, _ks in (("succession", 100, None), ("neighbours", 100, [1, 4, 16, 64, 128]), ("purchase", 16, [1, 8, 64, 512]), ("supply", 4, [1, 16, 128])):
    query(f"x_exact_grid_{_name}")(_grid(_name, _count, workloads.EXACT, _ks))
    query(f"x_approximate_grid_{_name}")(_grid(_name, _count, workloads.APPROXIMATE, _ks))
query("x_rho_sweep")(lambda s, d: workloads.rho_sweep(graph(s, d, "succession"), pick_sources(graph(s, d, "succession"), 100), min(500, graph(s, d, "succession").n // 4)))
query("x_rho_sweep_purchase")(lambda s, d: workloads.rho_sweep(graph(s, d, "purchase"), pick_sources(graph(s, d, "purchase"), 8), min(500, graph(s, d, "purchase").n // 4)))
query("x_error_by_rank")(lambda s, d: workloads.errors_by_rank(graph(s, d, "succession"), pick_sources(graph(s, d, "succession"), 100)).withColumn("error", F.round("error", 8)))
query("x_error_by_walk_kind")(lambda s, d: workloads.errors_by_rank(graph(s, d, "purchase"), pick_sources(graph(s, d, "purchase"), 8)).groupBy("method").agg(F.round(F.avg("error"), 8).alias("error"), F.count("*").alias("ranks")))


@query("x_index_cost")
def index_cost(s, d):
    """Seconds and bytes of each index, on four graphs."""
    rows = [r for name in ("purchase", "supply", "succession", "neighbours") for r in workloads.index_costs(graph(s, d, name))]
    return _rows(s, rows, "graph string, method string, seconds double, bytes long")


@query("x_index_cost_tables")
def index_cost_tables(s, d):
    """The same for the indexes that are tables, built by joins."""
    g = graph(s, d, "succession")
    hubs, rows = g.nodes.orderBy(F.desc("in_deg"), "node").limit(60), [("graph", 0.0, table_bytes(g.edges))]
    for name, make in (("push_walk_indexed", lambda: table_bytes(pw.build_walk_index(g))), ("bidirectional_hub", lambda: bd.build_hub_index(g, 20).bytes()), ("block_solver", lambda: bs.build_block_index(g, hubs=hubs).bytes())):
        began = time.time()
        size = make()
        rows.append((name, round(time.time() - began, 3), size))
    return _rows(s, rows, "name string, seconds double, bytes long")


@query("x_scale_out")
def scale_out(s, d):
    """Seconds of 64 queries on one task and on more."""
    g, rows = graph(s, d, "succession"), []
    src = pick_sources(g, 64)
    for tasks in (1, 2, 4, 8):
        rows.append((tasks, round(metrics.timed(lambda t=tasks: adaptive._on_lists(g, src, 16, 1.0, PprParams(), False, False, t)), 3)))
    return _rows(s, rows, "tasks int, seconds double")


@query("x_would_stop")
def would_stop(s, d):
    """In which rounds the widths of all open nodes are a quarter of the gap or less."""
    g = graph(s, d, "succession")
    rounds = adaptive.rounds_of(g, pick_sources(g, 20), 16).withColumn("at", F.struct("source", "step"))
    gap = metrics.score_gap(_scores(s, d, "succession", 20), 16)
    return rounds.join(gap, "source").select("source", "step", "open", (F.col("beta") <= F.col("gap") / 4).alias("stops"))


@query("x_phases")
def phases(s, d):
    g = graph(s, d, "succession")
    out = adaptive.explain_phases(g, pick_sources(g, 1), QUICK, 0.001, 0.01, 2000)
    return out.agg(*[F.round(F.sum(c), 4).alias(c) for c in ("reserve_part", "reverse_part", "walk_part", "est")], F.count("*").alias("targets"))


query("x_walk_trace")(lambda s, d: walks.walk(graph(s, d, "geography"), walks.at_source(pick_sources(graph(s, d, "geography"), 1), 1), 0.2, "discount"))


query("x_ablation")(lambda s, d: workloads.ablation(graph(s, d, "succession"), pick_sources(graph(s, d, "succession"), 40), 16))
query("x_tighten")(lambda s, d: workloads.tightening(graph(s, d, "succession"), pick_sources(graph(s, d, "succession"), 40), 16))
query("x_tighten_neighbours")(lambda s, d: workloads.tightening(graph(s, d, "neighbours"), pick_sources(graph(s, d, "neighbours"), 40), 16))


_REC = sql.with_truth("purchase", 4, 40, "SELECT source, node, round(p_retailprice, 2) AS price FROM (SELECT r.source, r.node, p_retailprice, row_number() OVER (PARTITION BY r.source ORDER BY r.rank) AS place FROM r JOIN part ON r.node = p_partkey * 2 + 1 WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.src = r.source AND e.dst = r.node)) WHERE place <= 10")


@query("x_recommend", _REC)
def recommend(s, d):
    """Parts near a node that it has no edge to yet, with their price for a second ranking."""
    g = graph(s, d, "purchase")
    r = _truth(s, d, "purchase", 4, 40)
    near = g.pairs.select(F.col("src").alias("source"), F.col("dst").alias("node")).join(F.broadcast(pick_sources(g, 4)), "source", "left_semi")
    fresh = r.join(near, ["source", "node"], "left_anti")
    parts = load(s, d, "part").select((F.col("p_partkey") * 2 + 1).alias("node"), "p_retailprice")
    place = F.row_number().over(Window.partitionBy("source").orderBy("rank"))
    return fresh.join(parts, "node").withColumn("place", place).filter("place <= 10").select("source", "node", F.round("p_retailprice", 2).alias("price"))


# --- operators around the methods --------------------------------------------
_E = "WITH " + sql.graph_ctes("purchase")
query("degree_histogram", _E + "z AS (SELECT 1) SELECT out_deg AS degree, count(*)::BIGINT AS nodes FROM nodes GROUP BY out_deg")(lambda s, d: graph(s, d, "purchase").nodes.groupBy(F.col("out_deg").cast("long").alias("degree")).agg(F.count("*").alias("nodes")))
query("transition_rows", _E + "z AS (SELECT 1) SELECT src, round(sum(1.0::DOUBLE / deg), 8) AS total FROM e GROUP BY src")(lambda s, d: _rounded(graph(s, d, "purchase").edges.groupBy("src").agg(F.sum(1.0 / F.col("out_deg")).alias("total")), "total"))
query("window_graph", "SELECT DISTINCT o_custkey * 2 AS src, l_partkey * 2 + 1 AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1997-01-01'")(lambda s, d: load(s, d, "orders").filter("o_orderdate >= timestamp_ntz '1996-01-01' and o_orderdate < timestamp_ntz '1997-01-01'").join(load(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).select((F.col("o_custkey") * 2).alias("src"), (F.col("l_partkey") * 2 + 1).alias("dst")).distinct())
for _hint in ("broadcast", "merge", "shuffle_hash"):
    query(f"join_{_hint}", "SELECT o_custkey, count(*)::BIGINT AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey")(lambda s, d, h=_hint: _joined(s, d, h))


def _joined(s, d, hint):
    """Lines by customer; orders are broadcast only if their files are small, as every worker and the driver hold them."""
    orders = load(s, d, "orders").select("o_orderkey", "o_custkey")
    if hint != "broadcast" or file_bytes(orders) <= MOST_BROADCAST:
        orders = orders.hint(hint)
    return load(s, d, "lineitem").select("l_orderkey").join(orders, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(F.count("*").alias("n"))


query("two_hop_reach", "WITH p AS (SELECT DISTINCT l_suppkey AS s, l_partkey AS p FROM lineitem) SELECT a.s, count(DISTINCT b.s)::BIGINT AS reach FROM p a JOIN p b ON a.p = b.p GROUP BY a.s")(lambda s, d: _two_hop(s, d))


def _two_hop(s, d):
    """How many suppliers have a part in common with each."""
    p = load(s, d, "lineitem").select(F.col("l_suppkey").alias("s"), F.col("l_partkey").alias("p")).distinct()
    return p.join(p.select(F.col("s").alias("t"), "p"), "p").groupBy("s").agg(F.countDistinct("t").alias("reach"))


query("edge_as_of", "SELECT a.event_id, max_by(b.event_id, (b.ts, b.event_id)) AS last_id FROM events a JOIN events b ON a.user_id = b.user_id AND (b.ts, b.event_id) < (a.ts, a.event_id) GROUP BY a.event_id".replace("max_by(b.event_id, (b.ts, b.event_id))", "arg_max(b.event_id, (b.ts, b.event_id))"))(lambda s, d: load(s, d, "events").withColumn("last_id", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))).filter("last_id is not null").select("event_id", "last_id"))
query("rollup_edges", "SELECT c_mktsegment, c_nationkey, count(*)::BIGINT AS edges FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY ROLLUP (c_mktsegment, c_nationkey)")(lambda s, d: load(s, d, "customer").join(load(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey")).rollup("c_mktsegment", "c_nationkey").agg(F.count("*").alias("edges")))
query("cube_edges", "SELECT p_brand, p_size, count(*)::BIGINT AS lines FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY CUBE (p_brand, p_size)")(lambda s, d: load(s, d, "part").join(load(s, d, "lineitem"), F.col("p_partkey") == F.col("l_partkey")).cube("p_brand", "p_size").agg(F.count("*").alias("lines")))
query("grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*)::BIGINT AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")(lambda s, d: (load(s, d, "orders").createOrReplaceTempView("orders_v"), s.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders_v GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"))[1])
query("degree_quantiles", _E + "z AS (SELECT 1) SELECT round(quantile_cont(out_deg, 0.5), 6) AS median, round(quantile_cont(out_deg, 0.99), 6) AS top FROM nodes")(lambda s, d: _rounded(graph(s, d, "purchase").nodes.agg(F.percentile("out_deg", 0.5).alias("median"), F.percentile("out_deg", 0.99).alias("top")), "median", "top", digits=6))
query("score_slope", sql.with_truth("purchase", 3, 40, "SELECT source, round(regr_slope(ln(score), ln(rank)), 6) AS slope FROM r WHERE rank <= 200 GROUP BY source"))(lambda s, d: _rounded(_truth(s, d, "purchase", 3, 40).filter("rank <= 200").groupBy("source").agg(F.regr_slope(F.log("score"), F.log("rank")).alias("slope")), "slope", digits=6))
query("ranking_windows", "SELECT s_suppkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER w AS q FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey)")(lambda s, d: _windows(s, d))


def _windows(s, d):
    w = Window.partitionBy("s_nationkey").orderBy(F.desc("s_acctbal"), "s_suppkey")
    return load(s, d, "supplier").select("s_suppkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("q"))


query("succession_edges", "SELECT src, dst, count(*)::BIGINT AS weight FROM (" + sql.PAIRS["succession"] + ") GROUP BY src, dst")(lambda s, d: succession_pairs(s, d).groupBy("src", "dst").agg(F.count("*").alias("weight")))
query("prefix_sums", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS upto FROM events")(lambda s, d: load(s, d, "events").select("event_id", F.round(F.sum("value").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)), 4).alias("upto")))
query("set_operations", "SELECT count(*)::BIGINT AS both FROM (SELECT DISTINCT l_partkey FROM lineitem WHERE l_suppkey % 2 = 0 INTERSECT SELECT DISTINCT l_partkey FROM lineitem WHERE l_suppkey % 2 = 1)")(lambda s, d: load(s, d, "lineitem").filter("l_suppkey % 2 = 0").select("l_partkey").intersect(load(s, d, "lineitem").filter("l_suppkey % 2 = 1").select("l_partkey")).agg(F.count("*").alias("both")))
query("edge_difference", "SELECT src, dst FROM (SELECT DISTINCT o_custkey AS src, l_partkey AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey EXCEPT SELECT o_custkey, l_partkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE l_quantity < 40)")(lambda s, d: _difference(s, d))


def _difference(s, d):
    e = load(s, d, "orders").join(load(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("src"), F.col("l_partkey").alias("dst"), "l_quantity")
    return e.select("src", "dst").distinct().exceptAll(e.filter("l_quantity < 40").select("src", "dst").distinct())


query("host_split", "SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, count(*)::BIGINT AS pages FROM pages GROUP BY 1")(lambda s, d: load(s, d, "pages").groupBy(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count("*").alias("pages")))
query("daily_slices", "SELECT date_trunc('day', ts)::DATE::VARCHAR AS day, count(DISTINCT user_id)::BIGINT AS users, round(sum(exp(-(date_diff('day', ts::DATE, DATE '2024-01-31')) / 10.0)), 6) AS recent FROM events GROUP BY 1")(lambda s, d: load(s, d, "events").groupBy(F.to_date("ts").cast("string").alias("day")).agg(F.countDistinct("user_id").alias("users"), F.round(F.sum(F.exp(-F.datediff(F.lit("2024-01-31").cast("date"), F.to_date("ts")) / 10.0)), 6).alias("recent")))
query("uniform_draws", "SELECT event_id, " + uniform_sql("42", "'draw'", "event_id") + " AS u FROM events")(lambda s, d: load(s, d, "events").select("event_id", uniform(42, "draw", F.col("event_id")).alias("u")))
query("neighbour_lists", "WITH " + sql.graph_ctes("succession") + "z AS (SELECT 1) SELECT src, len(list(dst))::BIGINT AS size, list_min(list(dst)) AS first FROM e GROUP BY src")(lambda s, d: graph(s, d, "succession").edges.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("l")).select("src", F.size("l").cast("long").alias("size"), F.element_at("l", 1).alias("first")))
query("json_edges", "SELECT user_id, (props->>'$.k')::BIGINT AS k, count(*)::BIGINT AS n FROM events GROUP BY 1, 2")(lambda s, d: load(s, d, "events").groupBy("user_id", F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n")))
query("vector_cosine", "SELECT a.vec_id, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 5) AS cosine FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")(lambda s, d: _cosine(s, d))


def _cosine(s, d):
    """Cosine of each vector with the next."""
    e = load(s, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    after = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("v").alias("q"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda x, y: x + y)
    return e.join(after, "vec_id").select("vec_id", F.round(dot("v", "q") / F.sqrt(dot("v", "v") * dot("q", "q")), 5).alias("cosine"))


query("outer_merge", "SELECT coalesce(a.nation, b.nation) AS nation, coalesce(customers, 0)::BIGINT AS customers, coalesce(suppliers, 0)::BIGINT AS suppliers FROM (SELECT c_nationkey AS nation, count(*) AS customers FROM customer WHERE c_acctbal > 0 GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS nation, count(*) AS suppliers FROM supplier GROUP BY 1) b ON a.nation = b.nation")(
    lambda s, d: load(s, d, "customer").filter("c_acctbal > 0").groupBy(F.col("c_nationkey").alias("nation")).agg(F.count("*").alias("customers")).join(load(s, d, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(F.count("*").alias("suppliers")), "nation", "full").na.fill(0, ["customers", "suppliers"])
)
query("approximate_reach", "SELECT l_suppkey AS supplier, true AS close FROM lineitem GROUP BY l_suppkey")(lambda s, d: load(s, d, "lineitem").groupBy(F.col("l_suppkey").alias("supplier")).agg((F.abs(F.approx_count_distinct("l_partkey", 0.01) - F.countDistinct("l_partkey")) <= 0.1 * F.countDistinct("l_partkey")).alias("close")))
query("time_frames", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW)::BIGINT AS recent FROM events")(
    lambda s, d: load(s, d, "events").withColumn("at", F.unix_micros(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("at").rangeBetween(-86_400_000_000, 0)).alias("recent"))
)
query("nested_answer", sql.with_truth("succession", 20, 110, "SELECT source, string_agg(node::VARCHAR, ',' ORDER BY rank) AS nodes, count(*)::BIGINT AS size FROM r WHERE rank <= 10 GROUP BY source"))(lambda s, d: _nested(s, d))


def _nested(s, d):
    """An answer as one array of structs a source."""
    rows = _scores(s, d, "succession", 20).filter("rank <= 10").groupBy("source").agg(F.sort_array(F.collect_list(F.struct("rank", "node", "score"))).alias("answer"))
    return rows.select("source", F.array_join(F.transform("answer", lambda x: x["node"].cast("string")), ",").alias("nodes"), F.size("answer").cast("long").alias("size"))


query("uniform_draws_arrow", "SELECT event_id, " + uniform_sql("42", "'draw'", "event_id") + " AS u FROM events")(lambda s, d: load(s, d, "events").select("event_id", _draw_arrow()("event_id").alias("u")))


def _draw_arrow():
    """The same draws by a vectorised function of Python."""

    @F.pandas_udf("double")
    def draw(x: pd.Series) -> pd.Series:
        from hashlib import md5

        return x.map(lambda i: int(md5(f"42:draw:{i}".encode()).hexdigest()[:8], 16) / 4294967296.0)

    return draw


query("spread_aggregate", "SELECT user_id, round(var_pop(value), 6) AS spread FROM events GROUP BY user_id")(lambda s, d: load(s, d, "events").groupBy("user_id").agg(_spread()("value").alias("spread")).withColumn("spread", F.round("spread", 6)))


def _spread():
    """Variance as a grouped function of Python, for what the built-in aggregates lack."""

    @F.pandas_udf("double")
    def spread(x: pd.Series) -> float:
        return float(x.var(ddof=0))

    return spread


def _edge_list(kind):
    def run(s, d):
        path = f"{folder(s)}/edge-list-{uuid.uuid4().hex}"
        graph(s, d, "succession").edges.select("src", "dst").write.format(kind).save(path)
        return read_edge_list(s, path, kind).groupBy("src").agg(F.count("*").alias("n"))

    return run


for _kind in ("csv", "json"):
    query(f"edge_list_{_kind}", "WITH " + sql.graph_ctes("succession") + "z AS (SELECT 1) SELECT src, count(*)::BIGINT AS n FROM e GROUP BY src")(_edge_list(_kind))


@query("partitioned_answer", sql.with_truth("succession", 20, 110, "SELECT (source % 4)::INT AS bucket, count(*)::BIGINT AS n FROM r WHERE rank <= 10 AND source % 4 IN (1, 2) GROUP BY 1"))
def partitioned_answer(s, d):
    """An answer stored in folders by source, of which two are read back."""
    path = f"{folder(s)}/answers-{uuid.uuid4().hex}"
    _scores(s, d, "succession", 20).filter("rank <= 10").withColumn("bucket", (F.col("source") % 4).cast("int")).write.partitionBy("bucket").parquet(path)
    return s.read.parquet(path).filter("bucket in (1, 2)").groupBy("bucket").agg(F.count("*").alias("n"))


query("pivot_types", "SELECT user_id, count(*) FILTER (event_type = 'click')::BIGINT AS click, count(*) FILTER (event_type = 'view')::BIGINT AS view FROM events GROUP BY user_id")(lambda s, d: load(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0))
query("reverse_maps")(lambda s, d: push.reverse_push(graph(s, d, "succession"), pick_sources(graph(s, d, "succession"), 3).withColumnRenamed("source", "target"), 0.2, 0.05).filter("residue > 0").groupBy("node").agg(F.map_from_entries(F.collect_list(F.struct("target", F.round("residue", 6)))).alias("lists")))
query("mass_moments", "SELECT user_id, count(*)::BIGINT AS n, round(sum(value), 4) AS s1, round(sum(value * value), 4) AS s2 FROM events GROUP BY user_id")(lambda s, d: load(s, d, "events").groupBy("user_id").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("s1"), F.round(F.sum(F.col("value") * F.col("value")), 4).alias("s2")))


@query("bucketed_edges", _E + "z AS (SELECT 1) SELECT src, count(*)::BIGINT AS n FROM e GROUP BY src")
def bucketed_edges(s, d):
    by_src, _ = graph(s, d, "purchase").bucketed(8, f"edges_{uuid.uuid4().hex[:8]}")
    return s.table(by_src).groupBy("src").agg(F.count("*").alias("n"))



# --- streams and SQL --------------------------------------------------------
query("stream_tumbling", "SELECT date_trunc('day', ts) AS start, event_type, count(*)::BIGINT AS n FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2")(lambda s, d: arriving.windowed_counts(s, d).select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n"))
query("stream_sliding")(lambda s, d: arriving.windowed_counts(s, d, "1 day", "12 hours"))
query("stream_sessions")(lambda s, d: arriving.sessions(s, d))
query("stream_distinct", "SELECT DISTINCT event_id FROM events")(lambda s, d: arriving.distinct_events(s, d))
query("stream_degrees", "SELECT user_id, count(*)::BIGINT AS events FROM events GROUP BY user_id")(lambda s, d: arriving.degrees(s, d))


query("stream_batches", "SELECT count(*)::BIGINT AS events, count(DISTINCT user_id)::BIGINT AS users, 5 AS batches FROM events")(lambda s, d: arriving.batches(s, d, 5))
query("stream_late_rows")(lambda s, d: _rows(s, [arriving.late_rows(s, d)], "kept long, dropped long"))


def _arrived(s, d) -> DataFrame:
    day = load(s, d, "events").select("ts", "event_id", "user_id", F.floor(F.dayofmonth("ts") / 11).cast("int").alias("part"))
    e = day.withColumn("dst", F.lead("user_id").over(Window.partitionBy("part").orderBy("ts", "event_id"))).filter("dst is not null and user_id <> dst")
    return cut(e.select(F.col("user_id").alias("src"), "dst", "part"), "arriving")


@query("x_evolving_graph")
def evolving_graph(s, d):
    """The nearest nodes after each ten days of events, from the edges so far."""
    out = None
    for i, x in enumerate(arriving.versions(_arrived(s, d), "ts", "part", lambda g: adaptive.precise_topk(g, pick_sources(g, 1), 5))):
        x = x.select("source", "rank", "node", F.round("score", 6).alias("score"), "certified").withColumn("version", F.lit(i))
        out = x if out is None else out.unionByName(x)
    return out


@query("x_evolving_cost")
def evolving_cost(s, d):
    """After each ten days: seconds of an index-free query, and of building the indexes anew before they can answer."""
    rows = []

    def measure(g):
        lists = g.small_lists.value
        source = int(pick_sources(g, 1).first()[0])
        spent = [local.precise_topk(lists, source, 5).seconds]
        for method in ("push_walk_indexed", "bidirectional_hub", "block_solver"):
            began = time.perf_counter()
            workloads.build_index(lists, method)
            spent.append(time.perf_counter() - began)
        rows.append((len(rows), g.n, g.m, *[round(x, 5) for x in spent]))
        return g.nodes

    arriving.versions(_arrived(s, d), "ts", "part", measure)
    return _rows(s, rows, "version int, nodes long, edges long, precise_topk double, push_walk_indexed double, bidirectional_hub double, block_solver double")


_TOP = sql.with_truth("succession", 3, 60, "SELECT source, node, round(score, 7) AS score FROM r WHERE source = (SELECT min(source) FROM s) AND rank <= 10")


@query("sql_topk", _TOP)
def sql_topk(s, d):
    g = graph(s, d, "succession")
    sqlsurface.register(s, g)
    return sqlsurface.sql_topk(s, pick_sources(g, 3).agg(F.min("source")).first()[0], 10).select("source", "node", "score")


query("sql_gain", "WITH RECURSIVE " + sql.graph_ctes("succession") + "z AS (SELECT 1) SELECT node, round((pow(2, 1.0::DOUBLE / out_deg) - 1) / log2(in_deg + 1), 8) AS gain FROM nodes")(lambda s, d: (sqlsurface.register(s, graph(s, d, "succession")), s.sql("SELECT node, round(ppr_gain(1D / out_deg, CAST(in_deg AS DOUBLE)), 8) AS gain FROM nodes"))[1])
