"""An indexed exact solver: hubs, blocks of what is left, and a Schur complement.

H = I - (1 - alpha) P^T. Without the hubs the graph falls into blocks, whose
inverses are small; the hubs' system is S = H22 - H21 H11^-1 H12. Building
costs one dense inverse per block and a sparse product. A query solves S x = b
by iteration to ``eps``: the columns of I - S sum to at most 1 - alpha, so the
error shrinks by that factor a round at least, and nothing dense over the hubs
is made. A block is inverted in one place; ``most_block`` bounds it, and a
graph whose blocks are larger needs more hubs.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.state import cut, size_checked, table_bytes
from ..sources.graphs import Graph


#: Rounds in one plan.
CHAIN = 10


@dataclass
class BlockIndex:
    hubs: DataFrame  # node
    block_inverse: DataFrame  # i, j, v
    to_hubs: DataFrame  # H21: i (hub), j (spoke), v
    from_hubs: DataFrame  # H12: i (spoke), j (hub), v
    schur: DataFrame  # S: i, j, v
    alpha: float

    def bytes(self) -> int:
        return sum(table_bytes(t) for t in (self.block_inverse, self.to_hubs, self.from_hubs, self.schur))


def blocks(spokes: DataFrame, edges: DataFrame) -> DataFrame:
    """(node, block): least node reachable without hubs."""
    label = cut(spokes.select("node", F.col("node").alias("block")), "block")
    while True:
        near = edges.join(label, F.col("src") == F.col("node")).groupBy("dst").agg(F.min("block").alias("b"))
        new = label.join(near, F.col("node") == F.col("dst"), "left").select("node", F.least("block", F.coalesce("b", "block")).alias("block"), (F.col("b") < F.col("block")).alias("moved"))
        new = cut(new, "block")
        if new.filter("moved").isEmpty():
            return new.select("node", "block")
        label = new.select("node", "block")


def build_block_index(graph: Graph, hub_share: float = 0.05, alpha: float = 0.2, most_block: int = 4000, hubs: DataFrame | None = None) -> BlockIndex:
    count = max(1, int(graph.n * hub_share))
    hubs = cut(graph.nodes.orderBy(F.desc(F.col("in_deg") + F.col("out_deg")), "node").limit(count).select("node") if hubs is None else hubs.select("node"), "hubs")
    spokes = graph.nodes.select("node").join(hubs, "node", "left_anti")
    h = graph.edges.select(F.col("dst").alias("i"), F.col("src").alias("j"), (-(1 - alpha) / F.col("out_deg")).alias("v")).unionByName(graph.nodes.select(F.col("node").alias("i"), F.col("node").alias("j"), F.lit(1.0).alias("v")))
    mark = hubs.select(F.col("node").alias("k"), F.lit(True).alias("hub"))
    h = h.join(mark.withColumnsRenamed({"k": "i", "hub": "hi"}), "i", "left").join(mark.withColumnsRenamed({"k": "j", "hub": "hj"}), "j", "left")
    h = cut(h.select("i", "j", "v", F.coalesce("hi", F.lit(False)).alias("hi"), F.coalesce("hj", F.lit(False)).alias("hj")), "system")
    inner = graph.edges.select("src", "dst").join(spokes.select(F.col("node").alias("src")), "src", "left_semi").join(spokes.select(F.col("node").alias("dst")), "dst", "left_semi")
    both = cut(inner.unionByName(inner.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct(), "inner")
    part = cut(blocks(spokes, both), "blocks")
    largest = part.groupBy("block").count().agg(F.coalesce(F.max("count"), F.lit(0))).first()[0]
    if largest > most_block:
        raise ValueError(f"a block of {largest} nodes: take more hubs")

    def invert(pdf: pd.DataFrame) -> pd.DataFrame:
        nodes = np.unique(pdf[["i", "j"]].to_numpy())
        a = np.zeros((len(nodes), len(nodes)))
        np.add.at(a, (np.searchsorted(nodes, pdf["i"]), np.searchsorted(nodes, pdf["j"])), pdf["v"].to_numpy())
        x = np.linalg.inv(a)
        r, c = np.nonzero(np.abs(x) > 1e-14)
        return pd.DataFrame({"i": nodes[r], "j": nodes[c], "v": x[r, c]})

    h11 = h.filter("not hi and not hj").join(part, F.col("i") == F.col("node")).select("block", "i", "j", "v")
    inverse = cut(h11.groupBy("block").applyInPandas(lambda pdf: invert(pdf), "i long, j long, v double"), "block-inverse")
    h21, h12, h22 = (cut(h.filter(t).groupBy("i", "j").agg(F.sum("v").alias("v")), "part") for t in ("hi and not hj", "not hi and hj", "hi and hj"))
    left = product(h21, inverse)
    s = h22.unionByName(product(left, h12).select("i", "j", (-F.col("v")).alias("v"))).groupBy("i", "j").agg(F.sum("v").alias("v"))
    return BlockIndex(hubs, inverse, h21, h12, cut(s, "schur"), alpha)


def product(a: DataFrame, b: DataFrame) -> DataFrame:
    x, y = a.select("i", F.col("j").alias("m"), F.col("v").alias("x")), b.select(F.col("i").alias("m"), "j", F.col("v").alias("y"))
    return x.join(y, "m").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("v"))


def _apply(a: DataFrame, q: DataFrame) -> DataFrame:
    """Matrix times a vector of each source: (source, node, score)."""
    return a.join(q, F.col("j") == F.col("node")).groupBy("source", F.col("i").alias("node")).agg(F.sum(F.col("v") * F.col("score")).alias("score"))


def block_solve(index: BlockIndex, sources: DataFrame, eps: float = 1e-10) -> DataFrame:
    """(source, node, score), exact up to ``eps``."""
    e = sources.select("source", F.col("source").alias("node"), F.lit(index.alpha).alias("score"))
    e1, e2 = e.join(index.hubs, "node", "left_anti").select("source", "node", "score"), e.join(index.hubs, "node", "left_semi").select("source", "node", "score")
    y = _apply(index.to_hubs, _apply(index.block_inverse, e1))
    b2 = cut(e2.unionByName(y.select("source", "node", (-F.col("score")).alias("score"))).groupBy("source", "node").agg(F.sum("score").alias("score")), "hub-side")
    # x = b + (I - S) x
    rest = size_checked(cut(index.schur.select("i", "j", (F.when(F.col("i") == F.col("j"), 1.0).otherwise(0.0) - F.col("v")).alias("v")), "schur-rest"))
    x2, rounds = b2, math.ceil(math.log(eps) / math.log(1 - index.alpha))
    for i in range(rounds):
        x2 = b2.unionByName(_apply(rest, x2)).groupBy("source", "node").agg(F.sum("score").alias("score"))
        if i % CHAIN == CHAIN - 1:
            x2 = cut(x2, "hub-scores")
    x2 = cut(x2, "hub-scores")
    b1 = e1.unionByName(_apply(index.from_hubs, x2).select("source", "node", (-F.col("score")).alias("score"))).groupBy("source", "node").agg(F.sum("score").alias("score"))
    return _apply(index.block_inverse, b1).unionByName(x2)
