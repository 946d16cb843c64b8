"""Connected components for co-occurrence graphs, by pointer doubling over contracted edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coaccess.session import cut


def components(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """``id, component`` (smallest id) for the ends of ``edges`` (a, b) and for ``vertices`` (id)."""
    left = cut(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())
    ends = edges.select(F.col("a").alias("id")).unionByName(edges.select(F.col("b").alias("id")))
    label = (ends if vertices is None else ends.unionByName(vertices.select("id"))).distinct().withColumn("to", F.col("id"))
    while not left.isEmpty():
        both = left.unionByName(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        root = cut(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("id"), F.least("a", "m").alias("to")))
        moved = True
        while moved:
            nxt = root.select(F.col("id").alias("to"), F.col("to").alias("far"))
            step = cut(root.join(nxt, "to").select("id", F.col("far").alias("to"), (F.col("far") != F.col("to")).alias("moved")))
            root, moved = step.select("id", "to"), not step.where("moved").isEmpty()
        nxt = root.select(F.col("id").alias("to"), F.col("to").alias("far"))
        label = cut(label.join(nxt, "to", "left").select("id", F.coalesce("far", "to").alias("to")))
        side = lambda x: root.select(F.col("id").alias(x), F.col("to").alias(f"r{x}"))
        left = left.join(side("a"), "a").join(side("b"), "b").where("ra != rb")
        left = cut(left.select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct())
    return label.select("id", F.col("to").alias("component"))
