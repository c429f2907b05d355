"""Views and functions for users of SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from .sources.graphs import Graph


def register(spark: SparkSession, graph: Graph, truth: DataFrame | None = None) -> None:
    """Views edges, nodes and ppr_truth; functions ppr_half_width, ppr_gain and the table function ppr_topk."""
    graph.edges.createOrReplaceTempView("edges")
    graph.nodes.createOrReplaceTempView("nodes")
    if truth is not None:
        truth.createOrReplaceTempView("ppr_truth")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ppr_half_width(s2 DOUBLE, n DOUBLE, rng DOUBLE, p DOUBLE) RETURNS DOUBLE RETURN sqrt(2 * s2 * ln(3 / p) / n) + 3 * rng * ln(3 / p) / n")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ppr_gain(score DOUBLE, place DOUBLE) RETURNS DOUBLE RETURN (pow(2, score) - 1) / log2(place + 1)")
    shared = graph.small_lists

    @udtf(returnType="node: bigint, score: double")
    class TopK:
        """The k nearest nodes of a source, by push iteration on the neighbour lists that every worker holds."""

        def eval(self, source: int, k: int):
            from ripplerank.operators.local import ranked

            g = shared.value
            score = g.power(g.place(source), 0.2, 60)
            for i in ranked(score, g.nodes, k):
                yield int(g.nodes[i]), float(score[i])

    spark.udtf.register("ppr_topk", TopK)


def sql_topk(spark: SparkSession, source: int, k: int) -> DataFrame:
    return spark.sql(f"SELECT node, round(score, 7) AS score FROM ppr_topk({source}, {k})").withColumn("source", F.lit(source).cast("long"))
