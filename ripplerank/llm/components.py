"""Connected components of a table of links, by alternating stars.

Each round joins every node's larger neighbours, then its smaller ones, to
the least node seen around it. The links end as stars around the least node
of each component. Nothing is collected; every round is written to the
shared folder, so its plan stays short and a lost executor costs a reread.
A table of at most ``FEW`` links, counted first, is joined up in one task
instead, which takes 30 MB for it.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import cut


def _state(links: DataFrame) -> tuple:
    return tuple(links.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % 1_000_003), F.bit_xor(F.xxhash64("b", "a"))).first())


FEW = 400_000


def _join_up(batches):
    """(node, least) of all the links of a few batches, by halving paths."""
    held = [np.column_stack([np.asarray(b.column(0)), np.asarray(b.column(1))]) for b in batches]
    if not held:
        return
    links = np.concatenate(held)
    nodes, at = np.unique(links, return_inverse=True)
    up = list(range(len(nodes)))
    for a, b in at.reshape(-1, 2).tolist():
        while up[a] != a:
            up[a] = a = up[up[a]]
        while up[b] != b:
            up[b] = b = up[up[b]]
        up[max(a, b)] = min(a, b)
    for i in range(len(up)):  # a parent is never above its child
        up[i] = up[up[i]]
    yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(nodes[up])], names=["node", "least"])


def components(links: DataFrame, most_rounds: int = 60, few: int = FEW) -> DataFrame:
    """(a, b) links of longs to (node, least): each node that has a link, with the least node of its component."""
    links = links.filter("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    links = cut(links, "links")
    before = _state(links)
    if before[0] <= few:
        return cut(links.coalesce(1).mapInArrow(_join_up, "node long, least long"), "components")
    for _ in range(most_rounds):
        # Large star: what lies above a node moves to the least around that node.
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = links.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
        up = both.join(least, F.col("a") == F.col("u"), "left").select("a", "b", F.coalesce("m", "a").alias("m"))
        large = up.filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        # Small star: a node and what lies below it move to the least below it.
        least = large.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
        down = large.join(least, F.col("a") == F.col("u"))
        small = down.filter("b != m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
        links = cut(small.distinct(), "links")
        after = _state(links)
        if after == before:
            return links.select(F.col("a").alias("node"), F.col("b").alias("least")).unionByName(links.select(F.col("b").alias("node"), F.col("b").alias("least")).distinct())
        before = after
    raise RuntimeError(f"no end after {most_rounds} rounds")
