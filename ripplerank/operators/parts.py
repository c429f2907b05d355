"""Sources on neighbour lists that one task holds, also where the whole graph's fit no worker.

A source needs what it can reach: all its mass, walks and pushes stay there, and
every node elsewhere has score 0. So each source is run on that part, whatever
the size of the graph. A graph that fits is sent to all workers, one of more
than ``MOST_LISTED`` and at most ``MOST_HELD`` edges in one direction, and each
task lists what its sources reach. Of larger graphs, what is
reached is found for 64 sources at a time, as bits that pass along all edges by
blocks; the edges of each part go to one task each. Sources that reach more than
``MOST_LISTED`` edges there are left to a method for any size.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from ..plans.state import cut
from ..sources import graphs
from ..sources.graphs import Graph
from . import blocks
from .local import Lists, Neighbours, runs

#: Rounds after which a source still on its way counts as one that reaches too much.
MOST_ROUNDS = 64


def reached(graph: Graph, places: np.ndarray) -> tuple[np.ndarray, list[int]]:
    """Bits by node of the sources (at most 64) that reach it, and the sources whose parts are of a size to be listed."""
    b = graph.blocks
    kind = next(k for k in (np.uint8, np.uint16, np.uint32, np.uint64) if len(places) <= 8 * k().nbytes)
    bit = [kind(1 << i) for i in range(len(places))]
    bits, live = np.zeros((len(b.nodes), 1), kind), set(range(len(places)))
    np.bitwise_or.at(bits[:, 0], places, np.array(bit, kind))
    for _ in range(MOST_ROUNDS):
        new = bits | b.send(bits, np.bitwise_or)
        for i in sorted(live):
            if b.out_deg[new[:, 0] & bit[i] != 0].sum() > graphs.MOST_LISTED:
                live.discard(i)
                new &= ~bit[i]
        moved = np.bitwise_or.reduce(new ^ bits, axis=None)
        bits = new
        if not moved:
            break
    else:
        live = {i for i in live if not moved & bit[i]}
    return bits[:, 0], [i for i in sorted(live) if b.out_deg[bits[:, 0] & bit[i] != 0].any()]


def _parted(graph: Graph, every: np.ndarray, run: Callable, schema: str) -> tuple[DataFrame | None, np.ndarray]:
    """The rows of sources whose parts can be listed, and the other sources."""
    b, spark = graph.blocks, graph.blocks.spark
    place = np.searchsorted(b.nodes, every)
    found = graph.extra.setdefault("reached", {})  # an answer and what it is judged by start from the same sources
    key = every.tobytes()
    if key not in found:
        found.clear()
        found[key] = reached(graph, place)
    bits, fit = found[key]
    if not fit:
        return None, every
    # Sources that reach each other have the same part; its sources are dealt to some tasks.
    groups: dict[int, list[int]] = {}
    for i in fit:
        same = next((h for h in groups if int(bits[place[h]]) >> i & 1 and int(bits[place[i]]) >> h & 1), i)
        groups.setdefault(same, []).append(i)
    size = math.ceil(len(fit) / (2 * spark.sparkContext.defaultParallelism))
    parts = [(h, every[g[lo : lo + size]].tolist()) for h, g in groups.items() for lo in range(0, len(g), size)]
    shared, nodes, undirected = spark.sparkContext.broadcast(bits), b._held, not graph.directed

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = shared.value
        for batch in batches:
            for back, first, at in zip(batch["back"], batch["first"], batch["at"], strict=True):
                src, first, at = (np.frombuffer(x.as_buffer(), k) for x, k in ((back, np.int32), (first, np.int64), (at, np.int32)))
                of = bits[src]
                kept = np.flatnonzero(of)
                src, of, dst = src[kept], of[kept], np.repeat(at, np.diff(np.append(first, len(src))))[kept]
                for no, (h, _) in enumerate(parts):
                    own = of & of.dtype.type(1 << h) != 0
                    if own.any():
                        yield pa.RecordBatch.from_arrays([pa.array([no], pa.int32()), pa.array([src[own].tobytes()], pa.binary()), pa.array([dst[own].tobytes()], pa.binary())], names=["part", "src", "dst"])

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: dict[int, list] = {}
        for f in frames:
            for no, src, dst in zip(f["part"], f["src"], f["dst"], strict=True):
                held.setdefault(no, []).append((src, dst))
        for no in sorted(held):
            src, dst = (np.frombuffer(b"".join(x), np.int32) for x in zip(*held.pop(no), strict=True))
            own = np.unique(np.concatenate([np.unique(src), np.unique(dst)]))
            key = np.searchsorted(own, src) * len(own) + np.searchsorted(own, dst)
            del src, dst
            key.sort()
            g = Lists(nodes.value[own], (key // len(own)).astype(np.int32), (key % len(own)).astype(np.int32), nodes.value, undirected)
            del key
            yield from run(g, parts[no][1])

    out = b.table.mapInArrow(send, "part int, src binary, dst binary").repartitionById(len(parts), "part").mapInPandas(work, schema)
    return out, np.delete(every, fit)


def _wholly(graph: Graph, every: np.ndarray, run: Callable, schema: str) -> DataFrame:
    """The rows of sources that reach most of an undirected graph: some tasks make lists of all blocks, 4 bytes an edge, and take some sources each."""
    b, spark = graph.blocks, graph.blocks.spark
    tasks, names = max(1, min(len(every), spark.sparkContext.defaultParallelism)), to_arrow_schema(StructType.fromDDL(schema))
    nodes, degree = b._held, spark.sparkContext.broadcast(b.out_deg.astype(np.int32))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, dst, own = np.append(0, np.cumsum(degree.value, dtype=np.int64)), None, every[:0]
        for batch in batches:
            for task, back, at in zip(batch["task"], batch["back"], batch["at"], strict=True):
                if dst is None:  # in-neighbours are out-neighbours
                    dst, own = np.empty(first[-1], np.int32), every[task.as_py() :: tasks]
                at = np.frombuffer(at.as_buffer(), np.int32)
                dst[runs(first[at], first[at + 1] - first[at])] = np.frombuffer(back.as_buffer(), np.int32)
        batch = back = at = None  # else all of the last batch stays
        g = Neighbours(nodes.value, first, dst, True)
        for s in own.tolist():
            for f in run(g.part(s), [s]):
                yield pa.RecordBatch.from_pandas(f, names, preserve_index=False)

    to = spark.range(tasks).select(F.col("id").cast("int").alias("task"))
    rows = "spark.sql.execution.arrow.maxRecordsPerBatch"  # a row is a block: all rows at once would be all edges, in the worker and in the JVM
    before = spark.conf.get(rows)
    spark.conf.set(rows, "8")
    try:
        return cut(b.table.select("back", "at").crossJoin(F.broadcast(to)).repartitionById(tasks, "task").mapInArrow(work, schema), "by-all-blocks")
    finally:
        spark.conf.set(rows, before)


def on_lists(graph: Graph, sources: DataFrame, run: Callable, schema: str, beyond: Callable | None = None, tasks: int | None = None, whole: bool = False) -> DataFrame:
    """The frames that ``run(lists, ids of sources)`` yields; ``beyond(sources)`` has the rows of sources that reach too much.

    ``whole``: of an undirected graph of at most ``blocks.MOST_WHOLE`` edges, these take lists that a task makes of all blocks.
    """
    spark = sources.sparkSession
    every, out, left = np.sort(sources.select("source").toArrow()["source"].to_numpy()), [], []
    if graph.sent:
        shared = graph.neighbours

        def of_sent(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for f in frames:
                for s in f["source"].tolist():
                    yield from run(shared.value.part(s), [s])

        # Sources are dealt in turn: a task has one, or as many as any other.
        tasks = tasks or max(1, min(len(every), 16 * spark.sparkContext.defaultParallelism))
        dealt = spark.createDataFrame([(i % tasks, s) for i, s in enumerate(every.tolist())], "task int, source long")
        return dealt.repartitionById(tasks, "task").select("source").mapInPandas(of_sent, schema)
    for lo in range(0, len(every), 64):
        got, rest = _parted(graph, every[lo : lo + 64], run, schema)
        out += [got] if got is not None else []
        left += rest.tolist()
    if left and whole and not graph.directed and graph.m <= blocks.MOST_WHOLE:
        out.append(_wholly(graph, np.array(left), run, schema))
    elif left:
        if beyond is None:
            raise ValueError(f"more than {graphs.MOST_LISTED} edges are reached")
        out.append(beyond(spark.createDataFrame([(x,) for x in left], "source long")))
    rows = out[0]
    for x in out[1:]:
        rows = rows.unionByName(x)
    return rows
