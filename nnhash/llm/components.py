"""Connected components by alternating large-star and small-star steps on an edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch


def _large_star(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """Each node links its larger neighbours to the least node it knows.

    The least nodes are counted with partial results and stored before they are joined: both sides of the join then come
    from exchanges, so that Spark splits the rows of a node with very many neighbours among tasks.
    """
    both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = scratch.store(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m")), "least")
    return both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """Each node links itself and its smaller neighbours to the least of them."""
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = scratch.store(down.groupBy("a").agg(F.min("b").alias("m")), "least")
    moved = down.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.union(least.select("a", F.col("m").alias("b"))).where("a <> b").distinct()


def connected_components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, component) of the nodes that edges (a, b) name; a component is named by its least node.

    An empty table gives an empty table; self loops and edges with a null end are dropped, repeated edges count once,
    other columns are not looked at. Every round is written to the shared folder, so the lineage stays short. Rounds go on
    until one changes nothing; their number grows with the logarithm of the largest component.
    """
    now = scratch.store(edges.select("a", "b").where("a <> b").distinct(), "edges")
    seen = None
    while True:
        mark = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if mark == seen or mark[0] == 0:
            break
        seen = mark
        large = scratch.store(_large_star(now, scratch), "large")
        now = scratch.store(_small_star(large, scratch), "edges")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(now.select(F.col("b").alias("node"), F.col("b").alias("component"))).distinct()
