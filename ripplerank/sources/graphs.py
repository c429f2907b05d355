"""Graphs from tables: edge lists, builders, sinks of mass, bucketed storage.

A graph is two written tables. ``pairs``: src, dst; of an undirected graph each
edge is kept once and read both ways. ``nodes``: node, out_deg, in_deg. A third,
``edges``, is written when first asked for: src, dst, out_deg and src_in (degrees
of src), dst_deg and dst_in (of dst), so that push rounds look up no degrees.
Duplicate edges collapse, null ends are dropped. A node without out-edges gets a loop (``self_loop``), or an edge
to every asked source is up to the caller (``stop`` leaves it without).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.state import cut, cut_with, rows_checked, size_checked


#: Most edges of a graph whose neighbour lists are sent to every worker.
MOST_LISTED = 4_000_000
#: Most edges of a graph that is sent in one direction only (4 bytes an edge), of which a task lists what a source reaches.
MOST_HELD = 10_000_000
#: Most neighbours in a row of ``Graph.adjacency``.
CHUNK = 1024
#: Most bytes of such lists that are broadcast in joins, and bytes of a row of them besides its columns: head, keys, places in the map.
MOST_BROADCAST = 32 << 20
ROW_BYTES = 80
#: Most rows that joins hash in order to pass such lists by.
MOST_HASHED = 1_000_000
#: Ends of edges that a task counts at a time.
ENDS = 1 << 22
#: Cosines that a task holds at a time.
NEAR_CELLS = 1 << 22


@dataclass
class Graph:
    pairs: DataFrame
    nodes: DataFrame
    directed: bool
    name: str = ""
    extra: dict = field(default_factory=dict)
    #: Of an undirected graph: each edge in one direction.
    once: DataFrame | None = None

    @cached_property
    def n(self) -> int:
        return self.nodes.count()

    @cached_property
    def m(self) -> int:
        return self.pairs.count()

    @cached_property
    def edges(self) -> DataFrame:
        a = self.nodes.select(F.col("node").alias("src"), "out_deg", F.col("in_deg").alias("src_in"))
        b = self.nodes.select(F.col("node").alias("dst"), F.col("out_deg").alias("dst_deg"), F.col("in_deg").alias("dst_in"))
        return cut(self.pairs.join(a, "src").join(b, "dst").select("src", "dst", "out_deg", "src_in", "dst_deg", "dst_in"), "edges")

    @cached_property
    def out(self) -> DataFrame:
        """Edges, broadcast in joins if their files are small."""
        return size_checked(self.edges)

    @cached_property
    def with_stay(self) -> DataFrame:
        """Edges and, for each node, one row that stays (dst null)."""
        stay = self.nodes.select(F.col("node").alias("src"), F.lit(None).cast("long").alias("dst"), F.greatest("out_deg", F.lit(1)).alias("out_deg"))
        return size_checked(cut(self.edges.select("src", "dst", "out_deg").unionByName(stay), "stay"))

    def _chunks(self, edges: DataFrame, at: str, far: list[str], name: str) -> DataFrame:
        """(at, chunk, and an array for each of ``far``): the neighbours of a node by id, CHUNK a row, so that they move as few rows and no row is long.

        Broadcast in joins if they are small where they are hashed, on the driver first; files do not tell that.
        """
        place = F.row_number().over(Window.partitionBy(at).orderBy(far[0])) - 1
        rows = edges.withColumn("chunk", F.floor(place / CHUNK).cast("long")).groupBy(at, "chunk").agg(F.array_sort(F.collect_list(F.struct(*far))).alias("_far"))
        out = cut(rows.select(at, "chunk", *[F.col(f"_far.{c}").alias(c) for c in far]), name)
        return F.broadcast(out) if self._hashed(len(far)) <= MOST_BROADCAST else out

    def _hashed(self, arrays: int) -> int:
        """Bytes of such lists where they are hashed."""
        return (self.n + self.m // CHUNK) * (ROW_BYTES + 24 * arrays) + 9 * arrays * self.m

    @property
    def wide(self) -> bool:
        """If joins with ``adjacency`` shuffle."""
        return self._hashed(2) > MOST_BROADCAST

    def near(self, nodes: DataFrame) -> DataFrame | None:
        """The rows of ``adjacency`` of ``nodes``, of their neighbours and of those asked for before, broadcast in joins; None once they are too large."""
        if self.extra.get("near_nodes", self) is None:
            return None
        before, found = self.extra.get("near_nodes"), None
        asked = cut((nodes if before is None else nodes.unionByName(before)).distinct(), "near-nodes")
        for hop in range(2):
            of = rows_checked(asked).withColumnRenamed("node", "src")
            rows, seen = cut_with(self.adjacency.join(of, "src", "left_semi"), "near", rows=F.count("*"), ends=F.sum(F.size("dst")))
            if (seen["rows"] or 0) * (ROW_BYTES + 48) + 18 * (seen["ends"] or 0) > MOST_BROADCAST:
                break
            found, self.extra["near_nodes"] = F.broadcast(rows), asked
            if not hop:
                asked = cut(asked.unionByName(rows.select(F.explode("dst").alias("node"))).distinct(), "near-nodes")
        if found is None:  # even without neighbours
            self.extra["near_nodes"] = None
        return found

    def streamed(self, rows: DataFrame, most: int) -> DataFrame:
        """``rows``, of which there are at most ``most``, with a hint to hash them and pass the lists by, if these are shuffled and the rows are few: else all lists are sorted at every step."""
        return rows.hint("shuffle_hash") if self.wide and most <= MOST_HASHED else rows

    @cached_property
    def reverse_lists(self) -> DataFrame:
        """(at, chunk, to, to_deg, to_in): in-neighbours with their degrees."""
        back = self.edges.select(F.col("dst").alias("at"), F.col("src").alias("to"), F.col("out_deg").alias("to_deg"), F.col("src_in").alias("to_in"))
        return self._chunks(back, "at", ["to", "to_deg", "to_in"], "reverse-lists")

    @cached_property
    def adjacency(self) -> DataFrame:
        """(src, chunk, dst, dst_deg): neighbours by id, so that walks are reproducible."""
        return self._chunks(self.edges.select("src", "dst", "dst_deg"), "src", ["dst", "dst_deg"], "adjacency")

    @property
    def listed(self) -> bool:
        """If the neighbour lists fit a worker."""
        return self.m <= MOST_LISTED

    @property
    def sent(self) -> bool:
        """If the neighbours of all nodes are sent to every worker."""
        return self.listed or self.m <= MOST_HELD

    @property
    def neighbours(self):
        """What is sent, broadcast: lists, or neighbours in one direction; ``value.whole`` has the lists of all nodes."""
        return self.small_lists if self.listed else self.held

    @cached_property
    def small_lists(self):
        """The neighbour lists, broadcast; for graphs of at most MOST_LISTED edges (some 24 bytes each on a worker)."""
        if not self.listed:
            raise ValueError(f"more than {MOST_LISTED} edges: {self.m}")
        from ..operators.local import Lists

        nodes = np.sort(self.nodes.select("node").toArrow()["node"].to_numpy())
        # One long an edge, put in order in place: the driver holds little besides the lists.
        e = self.pairs.toArrow()
        key = np.empty(e.num_rows, np.int64)
        at = 0
        for b in e.to_batches():
            key[at : at + len(b)] = np.searchsorted(nodes, b["src"].to_numpy()) * len(nodes) + np.searchsorted(nodes, b["dst"].to_numpy())
            at += len(b)
        del e
        key.sort()
        return self.nodes.sparkSession.sparkContext.broadcast(Lists(nodes, (key // len(nodes)).astype(np.int32), (key % len(nodes)).astype(np.int32)))

    @cached_property
    def held(self):
        """The neighbours of all nodes, broadcast; for graphs of at most MOST_HELD edges."""
        if self.m > MOST_HELD:
            raise ValueError(f"more than {MOST_HELD} edges: {self.m}")
        from ..operators.local import Neighbours, Places

        place = Places(np.sort(self.nodes.select("node").toArrow()["node"].to_numpy()))
        n = len(place.nodes)
        e = (self.pairs if self.once is None else self.once).select("src", "dst").toArrow()
        key = np.empty(e.num_rows * (1 if self.once is None else 2), np.int64)
        at = 0
        for b in e.to_batches():
            src, dst = (place(b[c].to_numpy()).astype(np.int64) for c in ("src", "dst"))
            for x, y in ((src, dst), (dst, src))[: 1 if self.once is None else 2]:
                key[at : at + len(x)] = x * n + y
                at += len(x)
        del e
        key.sort()
        first = np.searchsorted(key, np.arange(n + 1) * n)
        key %= n
        return self.nodes.sparkSession.sparkContext.broadcast(Neighbours(place.nodes, first, key.astype(np.int32), not self.directed))

    @cached_property
    def blocks(self):
        """The edges in blocks by destination, for graphs of any size; see ``operators.blocks``."""
        from ..operators.blocks import Blocks

        return Blocks(self)

    def bucketed(self, buckets: int, name: str) -> tuple[str, str]:
        """Saves the edges as two tables, bucketed by src and by dst: joins on either end then need no exchange of edges."""
        out = []
        for end in ("src", "dst"):
            table = f"{name}_by_{end}"
            self.edges.write.mode("overwrite").bucketBy(buckets, end).sortBy(end).saveAsTable(table)
            out.append(table)
        return out[0], out[1]


def _degrees(once: DataFrame, ends: int) -> DataFrame:
    """(node, out_deg, in_deg) of edges that also lead back: ends are counted some at a time and sent on in parts by node, not in rows."""
    parts = max(once.sparkSession.sparkContext.defaultParallelism, ends // ENDS)

    def some(held: list[np.ndarray]) -> pa.RecordBatch:
        node, count = np.unique(np.concatenate(held), return_counts=True)
        part = ((node.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)) % np.uint64(parts)).astype(np.int32)
        order = np.argsort(part, kind="stable")
        edge = np.flatnonzero(np.append(True, np.diff(part[order]) != 0))
        rows = [(node[i].tobytes(), count[i].tobytes()) for i in np.split(order, edge[1:])]
        return pa.RecordBatch.from_arrays([pa.array(part[order][edge]), *(pa.array(x, pa.binary()) for x in zip(*rows, strict=True))], names=["part", "node", "size"])

    def sent(batches):
        held, size = [], 0
        for b in batches:
            held += [b["src"].to_numpy(), b["dst"].to_numpy()] if len(b) else []
            size += 2 * len(b)
            if size >= ENDS:
                yield some(held)
                held, size = [], 0
        if size:
            yield some(held)

    def summed(batches):
        held = [(n.as_py(), c.as_py()) for b in batches for n, c in zip(b["node"], b["size"], strict=True)]
        if held:
            node, count = (np.frombuffer(b"".join(x), np.int64) for x in zip(*held, strict=True))
            node, at = np.unique(node, return_inverse=True)
            deg = pa.array(np.bincount(at, count).astype(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(node), deg, deg], names=["node", "out_deg", "in_deg"])

    return once.mapInArrow(sent, "part int, node binary, size binary").repartitionById(parts, "part").mapInArrow(summed, "node long, out_deg long, in_deg long")


def from_edges(pairs: DataFrame, directed: bool, sink_policy: str = "self_loop", name: str = "", self_loops: bool = True) -> Graph:
    """A graph from (src, dst) rows; an undirected one gets both directions and no loops."""
    if sink_policy not in ("self_loop", "stop"):
        raise ValueError(sink_policy)
    e = pairs.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).dropna()
    if not directed:
        # Every edge has one back: no node is without out-edges, and both degrees are one.
        # Few edges come twice, so they are dealt out before they are compared.
        e = e.filter("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).repartition("src", "dst").distinct()
        once, seen = cut_with(e, "edges-once", size=F.count("*"))
        e = once.unionByName(once.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        ends = 2 * (seen["size"] or 0)
        out = Graph(e, cut(_degrees(once, ends), "nodes"), directed, name, once=once)
        out.__dict__["m"] = ends
        return out
    if not self_loops:
        e = e.filter("src <> dst")
    e = cut(e.distinct(), "edges-raw")
    if sink_policy == "self_loop":
        ends = e.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
        sinks = ends.join(e.select(F.col("src").alias("node")).distinct(), "node", "left_anti")
        e = e.unionByName(cut(sinks.select(F.col("node").alias("src"), F.col("node").alias("dst")), "sinks"))
    degree = e.select(F.explode(F.array(F.struct(F.col("src").alias("node"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("node"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("x"))
    nodes = cut(degree.groupBy("x.node").agg(F.sum("x.o").alias("out_deg"), F.sum("x.i").alias("in_deg")), "nodes")
    return Graph(e, nodes, directed, name)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def purchase_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Customers (even ids) and the parts (odd ids) that they ordered."""
    return load(spark, d, "orders").select("o_orderkey", "o_custkey").join(load(spark, d, "lineitem").select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey")).select((F.col("o_custkey") * 2).alias("src"), (F.col("l_partkey") * 2 + 1).alias("dst"))


def supply_pairs(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").select((F.col("l_suppkey") * 2).alias("src"), (F.col("l_partkey") * 2 + 1).alias("dst"))


def co_order_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Parts of one order; orders hold few lines, so the self join grows with the table."""
    l = load(spark, d, "lineitem").select("l_orderkey", "l_partkey")  # noqa: E741
    r = l.select(F.col("l_orderkey").alias("k"), F.col("l_partkey").alias("dst"))
    return l.join(r, (F.col("l_orderkey") == F.col("k")) & (F.col("l_partkey") < F.col("dst"))).select(F.col("l_partkey").alias("src"), "dst")


def succession_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Each event's user and the user of the next event.

    Neighbours are found within days; the last event of a day meets the first
    of the next day that has any, from a table with one row a day.
    """
    e = load(spark, d, "events").select("ts", "event_id", "user_id", F.to_date("ts").alias("day"))
    here = F.lead("user_id").over(Window.partitionBy("day").orderBy("ts", "event_id"))
    first = e.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first_user"))
    after = first.select("day", F.lead("first_user").over(Window.orderBy("day")).alias("next_first"))
    return e.withColumn("dst", here).join(after, "day").select(F.col("user_id").alias("src"), F.coalesce("dst", "next_first").alias("dst")).filter("dst is not null and src <> dst")


def neighbour_pairs(spark: SparkSession, d: str, k: int = 10, block: int = 20_000) -> DataFrame:
    """k nearest by cosine, ties by id. All vectors meet blocks of bounded size; the blocks' best are merged."""
    v = load(spark, d, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").dropna()
    found = None
    ids: list[int] = []
    held: list[list[float]] = []

    def against(ids: list[int], held: list[list[float]]) -> DataFrame:
        x = np.array(held, np.float64)
        shared = spark.sparkContext.broadcast((np.array(ids), x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-30)))

        def run(frames):
            of, y = shared.value
            for f in frames:
                for lo in range(0, len(f), max(1, NEAR_CELLS // len(of))):
                    part = f.iloc[lo : lo + max(1, NEAR_CELLS // len(of))]
                    q = np.stack(part["embedding"].to_numpy()).astype(np.float64)
                    s = np.round(q / np.maximum(np.linalg.norm(q, axis=1, keepdims=True), 1e-30) @ y.T, 9)
                    node = part["vec_id"].to_numpy()
                    s[node[:, None] == of] = -2.0
                    size = min(k, len(of))
                    # All that reach the k-th cosine, so that ties go by id.
                    least = np.partition(s, len(of) - size, axis=1)[:, len(of) - size]
                    i, j = np.nonzero((s >= least[:, None]) & (s > -2.0))
                    order = np.lexsort((of[j], -s[i, j], i))
                    i, j = i[order], j[order]
                    first = np.searchsorted(i, np.arange(len(node)))
                    kept = np.arange(len(i)) - first[i] < size
                    i, j = i[kept], j[kept]
                    yield pd.DataFrame({"src": node[i], "dst": of[j], "cosine": s[i, j]})

        return v.mapInPandas(run, "src long, dst long, cosine double")

    for r in v.orderBy("vec_id").toLocalIterator():
        ids.append(r[0])
        held.append(list(r[1]))
        if len(ids) == block:
            part = against(ids, held)
            found, ids, held = part if found is None else found.unionByName(part), [], []
    if ids:
        part = against(ids, held)
        found = part if found is None else found.unionByName(part)
    best = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("cosine"), "dst"))
    return found.withColumn("r", best).filter(f"r <= {k}").select("src", "dst")


def token_id(token: Column) -> Column:
    """An odd id of 53 bits from an md5."""
    return F.conv(F.substring(F.md5(token.cast("binary")), 1, 13), 16, 10).cast("long") * 2 + 1


def link_pairs(spark: SparkSession, d: str, back: bool = False) -> DataFrame:
    """Pages (even ids) and the targets of their links (odd ids)."""
    p = load(spark, d, "pages").select((F.col("page_id") * 2).alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href"))
    p = p.select("src", token_id(F.col("href")).alias("dst"))
    return p.unionByName(p.select(F.col("dst").alias("src"), F.col("src").alias("dst"))) if back else p


def geography_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Customers, nations and regions by their keys, numbered apart."""
    c = load(spark, d, "customer").select((F.col("c_custkey") * 3).alias("src"), (F.col("c_nationkey").cast("long") * 3 + 1).alias("dst"))
    n = load(spark, d, "nation").select((F.col("n_nationkey").cast("long") * 3 + 1).alias("src"), (F.col("n_regionkey").cast("long") * 3 + 2).alias("dst"))
    return c.unionByName(n)


BUILDERS: dict[str, tuple[Callable, bool]] = {
    "purchase": (purchase_pairs, False), "supply": (supply_pairs, False), "co_order": (co_order_pairs, False), "succession": (succession_pairs, True),
    "neighbours": (neighbour_pairs, True), "links": (link_pairs, True), "geography": (geography_pairs, False),
}


def build(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    pairs, directed = BUILDERS[name]
    return from_edges(pairs(spark, sf_dir), directed, name=name)


def pick_sources(graph: Graph, count: int, seed: int = 42) -> DataFrame:
    """The nodes whose md5 with the seed is least."""
    return cut(graph.nodes.select(F.col("node").alias("source")).orderBy(F.md5(F.concat(F.lit(str(seed)), F.col("source").cast("string")).cast("binary")), "source").limit(count), "sources")


def read_edge_list(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """(src, dst) rows of text files with a declared schema."""
    schema = "src long, dst long"
    return spark.read.schema(schema).csv(path) if kind == "csv" else spark.read.schema(schema).json(path)
