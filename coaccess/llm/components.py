"""Connected components of an edge table, by contraction; nothing but round counters reaches the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coaccess.llm.common import cut


def follow(root: DataFrame) -> DataFrame:
    """``id, to`` with every pointer replaced by the last one of its chain."""
    while True:
        again = root.select(F.col("id").alias("to"), F.col("to").alias("further"))
        longer = cut(root.join(again, "to").select("id", F.col("further").alias("to"), (F.col("further") != F.col("to")).alias("moved")))
        root = longer.select("id", "to")
        if longer.where("moved").isEmpty():
            return root


def components(edges: DataFrame) -> DataFrame:
    """``id, component`` (smallest id that can be reached) for every end of ``edges`` (columns a, b).

    A round points every vertex at the smallest of itself and its neighbours, follows the pointers to their end by
    doubling, and contracts the graph: long paths go at once, hubs in two rounds.
    A component's smallest vertex always points at itself, so its id is the label that remains.
    """
    left = cut(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())
    found = None
    while True:
        both = left.unionByName(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        root = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("id"), F.least("a", "m").alias("to"))
        root = follow(cut(root))
        if found is None:
            found = root
        else:
            step = root.select(F.col("id").alias("to"), F.col("to").alias("further"))
            found = cut(found.join(step, "to", "left").select("id", F.coalesce("further", "to").alias("to")))
        ends = left.join(root.select(F.col("id").alias("a"), F.col("to").alias("ra")), "a").join(root.select(F.col("id").alias("b"), F.col("to").alias("rb")), "b")
        left = cut(ends.where("ra != rb").select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct())
        if left.isEmpty():
            return found.select("id", F.col("to").alias("component"))
