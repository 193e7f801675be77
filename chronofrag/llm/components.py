"""Connected components over an edge table, by rounds that only shuffle."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Rounds


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of ``edges`` (a, b): root is the smallest node reachable.

    Alternating large-star and small-star rounds: each node hands its larger
    neighbours to its smallest one, then its smaller ones. The number of edges
    never grows, chains shrink by half or more a round, and no node's
    neighbours are gathered in one place: only their minimum is, by partial
    aggregation. Ends when a round changes nothing. Each round's edges are
    written to the shared folder, so lineage stays short.
    """
    now = Rounds(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "cc")
    before = None
    while True:
        state = now.rows.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if before == (state["n"], state["h"]):
            break
        before = (state["n"], state["h"])
        now.put(_small_star(_large_star(now.rows)))
    return (
        now.rows.groupBy("a").agg(F.min("b").alias("root")).withColumnRenamed("a", "node")
        .union(now.rows.select(F.col("b").alias("node"), F.col("b").alias("root")))
        .groupBy("node")
        .agg(F.min("root").alias("root"))
    )


def _large_star(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of a node is linked with the smallest of its closed neighbourhood."""
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).union(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    return both.join(low, "u").where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Every smaller neighbour of a node, and the node, is linked with the smallest of them."""
    low = edges.groupBy("a").agg(F.min("b").alias("m"))
    linked = edges.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return linked.union(low.select("a", F.col("m").alias("b"))).distinct()
