"""SQL of the queries, for an engine with recursive common table expressions that may aggregate."""

from __future__ import annotations

from .functions.rng import uniform_sql

PAIRS = {
    "purchase": "SELECT o_custkey * 2 AS src, l_partkey * 2 + 1 AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "supply": "SELECT l_suppkey * 2 AS src, l_partkey * 2 + 1 AS dst FROM lineitem",
    "co_order": "SELECT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey",
    "succession": "SELECT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst",
    "links": """SELECT page_id * 2 AS src, ('0x' || substr(md5(href), 1, 13))::BIGINT * 2 + 1 AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages)""",
    "geography": "SELECT c_custkey * 3 AS src, c_nationkey::BIGINT * 3 + 1 AS dst FROM customer UNION ALL SELECT n_nationkey::BIGINT * 3 + 1, n_regionkey::BIGINT * 3 + 2 FROM nation",
}
DIRECTED = {"succession", "links"}


def graph_ctes(name: str) -> str:
    """e(src, dst, deg), nodes(node, out_deg, in_deg); ends with a comma."""
    pairs = PAIRS[name]
    if name in DIRECTED:
        raw = f"SELECT DISTINCT src, dst FROM ({pairs})"
    else:
        raw = f"SELECT DISTINCT src, dst FROM (SELECT src, dst FROM ({pairs}) UNION ALL SELECT dst, src FROM ({pairs})) WHERE src <> dst"
    return f"""e0 AS MATERIALIZED ({raw}),
e1 AS MATERIALIZED (SELECT src, dst FROM e0 UNION ALL SELECT DISTINCT dst, dst FROM e0 WHERE dst NOT IN (SELECT src FROM e0)),
nodes AS MATERIALIZED (SELECT node, sum(o)::BIGINT AS out_deg, sum(i)::BIGINT AS in_deg FROM (SELECT src AS node, 1 AS o, 0 AS i FROM e1 UNION ALL SELECT dst, 0, 1 FROM e1) GROUP BY node),
e AS MATERIALIZED (SELECT src, dst, n.out_deg AS deg FROM e1 JOIN nodes n ON n.node = src),
"""


def sources_cte(count: int, seed: int = 42) -> str:
    return f"s AS MATERIALIZED (SELECT node AS source FROM nodes ORDER BY md5('{seed}' || node::VARCHAR), node LIMIT {count}),\n"


def power_cte(rounds: int, alpha: float = 0.2) -> str:
    """truth(source, node, score)."""
    return f"""it AS (SELECT 0 AS round, source, source AS node, 1.0::DOUBLE AS mass FROM s
  UNION ALL SELECT round + 1, source, dst, sum({1 - alpha} * mass / deg) FROM it JOIN e ON node = src WHERE round < {rounds - 1} GROUP BY round, source, dst),
truth AS MATERIALIZED (SELECT source, node, sum({alpha} * mass) AS score FROM it GROUP BY source, node),
"""


def ranked_cte() -> str:
    return "r AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY source ORDER BY round(score, 12) DESC, node) AS rank FROM truth)\n"


def with_truth(name: str, count: int, rounds: int, rest: str) -> str:
    return "WITH RECURSIVE " + graph_ctes(name) + sources_cte(count) + power_cte(rounds) + ranked_cte() + rest


def push_sql(name: str, count: int, r_max: float, rounds: int, alpha: float = 0.2) -> str:
    return f"""WITH RECURSIVE {graph_ctes(name)}{sources_cte(count)}
ep AS MATERIALIZED (SELECT src, dst, deg FROM e UNION ALL SELECT node, NULL, out_deg FROM nodes),
it AS (SELECT 0 AS round, source, source AS node, 1.0::DOUBLE AS residue, 0.0::DOUBLE AS reserve FROM s
  UNION ALL SELECT round + 1, source, coalesce(dst, node),
    sum(CASE WHEN dst IS NULL THEN CASE WHEN residue > {r_max} * deg THEN 0 ELSE residue END ELSE {1 - alpha} * residue / deg END),
    sum(CASE WHEN dst IS NULL THEN reserve + CASE WHEN residue > {r_max} * deg THEN {alpha} * residue ELSE 0 END ELSE 0 END)
  FROM it JOIN ep ON node = src AND (dst IS NULL OR residue > {r_max} * deg) WHERE round < {rounds} GROUP BY round, source, coalesce(dst, node))
SELECT source, node, round(residue, 9) AS residue, round(reserve, 9) AS reserve FROM it WHERE round = {rounds}"""


def reverse_sql(name: str, count: int, r_max: float, rounds: int, alpha: float = 0.2) -> str:
    return f"""WITH RECURSIVE {graph_ctes(name)}{sources_cte(count)}
ep AS MATERIALIZED (SELECT dst AS hit, src AS "to", deg FROM e UNION ALL SELECT node, NULL, NULL FROM nodes),
it AS (SELECT 0 AS round, source AS target, source AS node, 1.0::DOUBLE AS residue, 0.0::DOUBLE AS reserve FROM s
  UNION ALL SELECT round + 1, target, coalesce("to", node),
    sum(CASE WHEN "to" IS NULL THEN CASE WHEN residue > {r_max} THEN 0 ELSE residue END ELSE {1 - alpha} * residue / deg END),
    sum(CASE WHEN "to" IS NULL THEN reserve + CASE WHEN residue > {r_max} THEN {alpha} * residue ELSE 0 END ELSE 0 END)
  FROM it JOIN ep ON node = hit AND ("to" IS NULL OR residue > {r_max}) WHERE round < {rounds} GROUP BY round, target, coalesce("to", node))
SELECT target, node, round(residue, 9) AS residue, round(reserve, 9) AS reserve FROM it WHERE round = {rounds}"""


def walk_sql(name: str, count: int, n_walks: int, kind: str, seed: int = 42, alpha: float = 0.2, most: int = 240) -> str:
    stop = 1 - (1 - alpha) ** 0.5 if kind == "discount" else alpha
    u = lambda what: uniform_sql(str(seed), f"'{what}'", "source", "walk", "step")
    if kind == "endpoint":
        score = f"SELECT source, node, round(count(*) / {n_walks}.0::DOUBLE, 9) AS score FROM (SELECT source, walk, arg_max(node, step) AS node FROM w GROUP BY source, walk) GROUP BY source, node"
    else:
        weight = f"{alpha} * pow({(1 - alpha) ** 0.5}::DOUBLE, step)" if kind == "discount" else f"{alpha}::DOUBLE"
        score = f"SELECT source, node, round(sum({weight}) / {n_walks}, 9) AS score FROM w GROUP BY source, node"
    return f"""WITH RECURSIVE {graph_ctes(name)}{sources_cte(count)}
adj AS MATERIALIZED (SELECT src, dst, deg, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS slot FROM e),
w AS (SELECT source, walk, 0 AS step, source AS node, out_deg AS deg FROM s JOIN nodes ON node = source, (SELECT unnest(range({n_walks})) AS walk)
  UNION ALL SELECT source, walk, step + 1, a.dst, n.out_deg FROM w JOIN adj a ON a.src = w.node AND a.slot = floor({u("slot")} * w.deg)::BIGINT JOIN nodes n ON n.node = a.dst
  WHERE step < {most} AND {u("stop")} >= {stop!r})
{score}"""


def moments_sql(name: str, count: int, n_walks: int) -> str:
    """Sums over discount walks of a walk's score of a node, and of its square."""
    whole = walk_sql(name, count, n_walks, "discount")
    head = whole[: whole.rindex("SELECT source, node, round(sum(")]
    return head + f""", per AS (SELECT source, walk, node AS target, sum(0.2::DOUBLE * pow({0.8**0.5}::DOUBLE, step)) AS x FROM w GROUP BY source, walk, node)
SELECT source, target, round(sum(x), 7) AS s1, round(sum(x * x), 7) AS s2 FROM per GROUP BY source, target"""


def grouped_reverse_sql(name: str, count: int, r_max: float, rounds: int, n_walks: int, alpha: float = 0.2) -> str:
    """Reverse pushes, each source its own target, with thresholds by in-degree and walk shares."""
    return f"""WITH RECURSIVE {graph_ctes(name)}{sources_cte(count)}
p AS MATERIALIZED (SELECT * FROM ({walk_sql(name, count, n_walks, "endpoint")})),
lim AS MATERIALIZED (SELECT s.source, n.node, {r_max} * sqrt(n.in_deg / coalesce(p.score, 1.0::DOUBLE / (SELECT count(*) FROM nodes))) AS most FROM s CROSS JOIN nodes n LEFT JOIN p ON p.source = s.source AND p.node = n.node),
ep AS MATERIALIZED (SELECT dst AS hit, src AS "to", deg FROM e UNION ALL SELECT node, NULL, NULL FROM nodes),
it AS (SELECT 0 AS round, source, source AS node, 1.0::DOUBLE AS residue, 0.0::DOUBLE AS reserve FROM s
  UNION ALL SELECT round + 1, it.source, coalesce("to", it.node),
    sum(CASE WHEN "to" IS NULL THEN CASE WHEN residue > most THEN 0 ELSE residue END ELSE {1 - alpha} * residue / deg END),
    sum(CASE WHEN "to" IS NULL THEN reserve + CASE WHEN residue > most THEN {alpha} * residue ELSE 0 END ELSE 0 END)
  FROM it JOIN lim ON lim.source = it.source AND lim.node = it.node JOIN ep ON it.node = hit AND ("to" IS NULL OR residue > most) WHERE round < {rounds} GROUP BY round, it.source, coalesce("to", it.node))
SELECT source, source AS target, node, round(residue, 9) AS residue, round(reserve, 9) AS reserve FROM it WHERE round = {rounds}"""
