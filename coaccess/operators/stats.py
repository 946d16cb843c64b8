"""Index statistics, samples and pruning: what the partitioner is built on."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coaccess.functions.hashing import md5_int


def index_frequency(cells: DataFrame) -> DataFrame:
    """``idx, n``: examples in which an index is not zero."""
    return cells.where("val != 0").groupBy("idx").agg(F.count(F.lit(1)).alias("n"))


def top_k_exact(cells: DataFrame, k: int) -> DataFrame:
    """The ``k`` most frequent indices; ties go to the smaller index."""
    return index_frequency(cells).orderBy(F.desc("n"), "idx").limit(k)


def top_k_sketch(cells: DataFrame, k: int, max_items: int = 10_000) -> DataFrame:
    """``idx, n`` from one pass with bounded state; exact when ``max_items`` covers the distinct indices."""
    found = cells.where("val != 0").agg(F.expr(f"approx_top_k(idx, {int(k)}, {int(max_items)})").alias("t"))
    return found.select(F.explode("t").alias("t")).select(F.col("t.item").alias("idx"), F.col("t.count").alias("n"))


def cms_build(cells: DataFrame, depth: int = 4, width: int = 4096, seed: int = 42) -> DataFrame:
    """Count-min sketch as a table ``row, bucket, n``: cells of one row add up, so tasks combine before they shuffle."""
    rows = F.explode(F.sequence(F.lit(0), F.lit(depth - 1)))
    each = cells.where("val != 0").select("idx", rows.alias("row"))
    bucket = md5_int("idx", "row", F.lit(str(seed))) % width
    return each.groupBy("row", bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


def cms_merge(*sketches: DataFrame) -> DataFrame:
    out = sketches[0]
    for s in sketches[1:]:
        out = out.unionByName(s)
    return out.groupBy("row", "bucket").agg(F.sum("n").alias("n"))


def cms_estimate(sketch: DataFrame, ids: DataFrame, depth: int = 4, width: int = 4096, seed: int = 42) -> DataFrame:
    """``idx, n``: the least of the cells that an index falls into; never below the true count."""
    rows = F.explode(F.sequence(F.lit(0), F.lit(depth - 1)))
    looks = ids.select("idx").distinct().select("idx", rows.alias("row"))
    looks = looks.withColumn("bucket", md5_int("idx", "row", F.lit(str(seed))) % width)
    small = F.broadcast(sketch)  # at most depth * width rows, whatever the data
    return looks.join(small, ["row", "bucket"], "left").groupBy("idx").agg(F.min(F.coalesce("n", F.lit(0))).alias("n"))


def save_frequency(cells: DataFrame, path: str) -> DataFrame:
    """Counts kept on disk, to which later batches can be added with ``add_frequency``."""
    index_frequency(cells).write.mode("overwrite").parquet(path)
    return cells.sparkSession.read.parquet(path)


def add_frequency(stored: DataFrame, cells: DataFrame) -> DataFrame:
    return stored.unionByName(index_frequency(cells)).groupBy("idx").agg(F.sum("n").alias("n"))


def reservoir_sample(examples: DataFrame, n: int, seed: int = 42, key: str = "ex_id") -> DataFrame:
    """``n`` examples, uniform without replacement: those with the smallest md5; the same in any order of rows."""
    order = F.md5(F.concat_ws("|", F.col(key).cast("string"), F.lit(str(seed))))
    return examples.select(key).distinct().orderBy(order, key).limit(n)


def reservoir_sample_streaming(examples: DataFrame, n: int, seed: int = 42, key: str = "ex_id") -> DataFrame:
    """Classical reservoir in each task (bounded by ``n`` rows), merged by random keys that keep every row equally likely."""
    import numpy as np
    import pyarrow as pa

    def fill(batches):
        from pyspark import TaskContext

        draw = np.random.default_rng((seed, TaskContext.get().partitionId()))
        ids, marks = np.zeros(0, np.int64), np.zeros(0)
        for batch in batches:
            ids = np.concatenate([ids, np.asarray(batch.column(0))])
            marks = np.concatenate([marks, draw.random(batch.num_rows)])
            if len(ids) > n:
                keep = np.argpartition(marks, n)[:n]
                ids, marks = ids[keep], marks[keep]
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(marks)], names=[key, "_mark"])

    return examples.select(key).mapInArrow(fill, f"{key} long, _mark double").orderBy("_mark", key).limit(n).select(key)


def sample_fraction(examples: DataFrame, fraction: float = 0.01, seed: int = 42, key: str = "ex_id") -> DataFrame:
    if not 0 < fraction <= 1:
        raise ValueError(f"fraction: in (0, 1], not {fraction}")
    if fraction == 1:
        return examples.select(key).distinct()
    return reservoir_sample(examples, math.ceil(fraction * examples.select(key).distinct().count()), seed, key)


def prune(cells: DataFrame, top: DataFrame) -> DataFrame:
    """Cells of the kept indices; ``top`` has K rows by construction, hence the broadcast."""
    return cells.join(F.broadcast(top.select("idx")), "idx", "left_semi")


def frequency_profile(cells: DataFrame, levels: tuple[int, ...] = (10, 100, 1000)) -> DataFrame:
    """Skew of a workload: Zipf exponent of rank against count, and the share of non-zeros in the top indices."""
    counts = index_frequency(cells)
    level = counts.groupBy("n").agg(F.count(F.lit(1)).alias("c"))  # as many rows as there are different counts
    w = Window.orderBy(F.desc("n"))
    level = level.withColumn("r1", F.sum("c").over(w)).withColumn("r0", F.col("r1") - F.col("c"))
    top = [F.sum(F.col("n") * F.greatest(F.lit(0), F.least("r1", F.lit(k)) - F.col("r0"))).alias(f"top_{k}") for k in levels]
    out = level.agg(
        F.sum("c").alias("dims"), F.sum(F.col("n") * F.col("c")).alias("nnz"), F.max("n").alias("max_n"),
        (-F.regr_slope(F.log("n"), F.log("r1"))).alias("zipf"), *top,
    )
    return out.select("dims", "nnz", "max_n", F.round("zipf", 6).alias("zipf"), *[F.round(F.col(f"top_{k}") / F.col("nnz"), 6).alias(f"share_{k}") for k in levels])
