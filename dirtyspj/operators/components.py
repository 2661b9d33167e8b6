"""Connected components of a graph given as edges, as joins and aggregates in rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirtyspj.operators.lineage import checkpointed


def _stars(edges: DataFrame) -> DataFrame:
    """One round: larger neighbours move to the least neighbour, then smaller ones do."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    large = both.join(least, "a").where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
    least = large.groupBy("a").agg(F.min("b").alias("m"))
    small = large.join(least, "a").where(F.col("b") != F.col("m")).select(F.col("b").alias("a"), F.col("m").alias("b"))
    return small.unionByName(least.select("a", F.col("m").alias("b"))).distinct()


def _open(edges: DataFrame) -> DataFrame:
    """Nodes for which edges (a, b) with a > b are not stars yet: with two edges down, or one down and one up."""
    ends = edges.select("a", F.lit(1).alias("down"), F.lit(0).alias("up")).unionByName(edges.select(F.col("b").alias("a"), F.lit(0).alias("down"), F.lit(1).alias("up")))
    return ends.groupBy("a").agg(F.sum("down").alias("down"), F.max("up").alias("up")).where("down > 1 or (down > 0 and up > 0)")


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(id, root) for every node with an edge to another; root is the least id of its component.

    Rounds of large and small stars shrink every component to one star around its least node, in
    about the logarithm of its diameter. Hubs are aggregated before they are joined, and each round
    is written to the checkpoint folder; the driver sees of it whether it was the last.
    """
    now = checkpointed(edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    while not _open(now).isEmpty():
        now = checkpointed(_stars(now))
    return now.select(F.col("a").alias("id"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("id"), F.col("b").alias("root")).distinct())


def more_components(roots: DataFrame, edges: DataFrame) -> DataFrame:
    """``components`` with further edges (a, b), by closing the graph of the components alone."""
    for c in "ab":
        edges = edges.join(roots.select(F.col("id").alias(c), F.col("root").alias(f"root_{c}")), c, "left")
    over = components(edges.select(F.coalesce("root_a", "a").alias("a"), F.coalesce("root_b", "b").alias("b")))
    new = over.select(F.col("id").alias("root"), F.col("root").alias("to"))
    moved = roots.join(new, "root", "left").select("id", F.coalesce("to", "root").alias("root"))
    return checkpointed(moved.unionByName(over.join(roots.select("id"), "id", "left_anti")))
