"""The online stage fed by a stream: a wave for each micro-batch, versioned and idempotent."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coaccess.operators.store import ModelTable
from coaccess.operators.train import gradient
from coaccess.sources.formats import to_cells


def stream_fit(rows: DataFrame, table: ModelTable, checkpoint: str, task: str = "svm", alpha: float = 1 / 1024, compact_every: int = 8, drift: Callable[[DataFrame, int], None] | None = None):
    """Query handle: every micro-batch of ``rows`` (row form) adds one delta; the batch's number is the version.

    A batch that is replayed after a failure finds its version taken and changes nothing. ``drift(cells, version)`` may
    look at a batch and ask for a new partitioning.
    """

    def wave(batch: DataFrame, number: int) -> None:
        cells, labels = to_cells(batch)
        g = gradient(cells, labels, table.read(cells), task)  # a batch reads its own indices only
        version = table.put_delta(g.select("idx", (-alpha * F.col("g")).alias("w")), number + 1)
        if drift is not None:
            drift(cells, version)
        if len(table.deltas) >= compact_every:
            table.compact()

    return rows.writeStream.foreachBatch(wave).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def top_k_drift(old: DataFrame, new: DataFrame) -> float:
    """Share of the old kept indices that the new ones no longer hold."""
    n = old.count()
    return 1 - old.join(new, "idx", "left_semi").count() / n if n else 0.0


def daily_counts(events: DataFrame, lateness: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", lateness).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sliding_counts(events: DataFrame, width: str = "1 hour", slide: str = "30 minutes", lateness: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", lateness).groupBy(F.window("ts", width, slide)).agg(F.count(F.lit(1)).alias("n"))


def session_counts(events: DataFrame, gap: str = "30 minutes", lateness: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", lateness).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def once_only(events: DataFrame, lateness: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"])


def mapped_stream(rows: DataFrame, index_map: DataFrame) -> DataFrame:
    """Stream-static join: entries of streamed examples under their composite keys."""
    each = rows.select("ex_id", "label", F.explode("feats").alias("e")).select("ex_id", "label", F.col("e.idx").alias("idx"), F.col("e.val").alias("val"))
    return each.join(F.broadcast(index_map), "idx", "left").withColumn("key", F.coalesce("key", "idx"))


def running_slices(deltas: DataFrame) -> DataFrame:
    """Stateful sum by key of streamed (key, w): a slice of the model that lives in the state store."""

    def add(key, frames, state):
        total = state.get[0] if state.exists else 0.0
        for frame in frames:
            total += float(frame["w"].sum())
        state.update((total,))
        yield pd.DataFrame({"key": [key[0]], "w": [total]})

    return deltas.groupBy("key").applyInPandasWithState(add, "key long, w double", "w double", "update", "NoTimeout")


def collect_available(query_source: DataFrame, name: str, mode: str, checkpoint: str, spark: SparkSession) -> DataFrame:
    """Run a streaming frame over what is there now into a memory table (tests, small results)."""
    query_source.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)
