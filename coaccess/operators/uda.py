"""User-defined aggregates of four calls, and the function kinds that SQL users can register."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from typing import Any

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from coaccess.operators.partition import merge_patterns


@dataclass
class Aggregate:
    """``init() -> state``, ``accumulate(state, pandas) -> state``, ``merge(a, b) -> state``, ``finish(state) -> rows``.

    A state is a tuple of the fields of ``state``; ``result`` is the schema of what ``finish`` gives.
    """

    init: Callable[[], tuple]
    accumulate: Callable[[tuple, pd.DataFrame], tuple]
    merge: Callable[[tuple, tuple], tuple]
    finish: Callable[[tuple], list[tuple]]
    state: T.StructType
    result: T.StructType

    def run(self, df: DataFrame, fan_in: int = 16) -> DataFrame:
        """One state a task, merged ``fan_in`` at a time so that no task holds more states than that at once."""
        names = self.state.names

        def fill(batches):
            state = self.init()
            for batch in batches:
                state = self.accumulate(state, batch)
            yield pd.DataFrame([state], columns=names)

        def join(group: pd.DataFrame) -> pd.DataFrame:
            rows = [tuple(r) for r in group[names].itertuples(index=False)]
            out = rows[0]
            for r in rows[1:]:
                out = self.merge(out, r)
            return pd.DataFrame([out], columns=names)

        def close(group: pd.DataFrame) -> pd.DataFrame:
            merged = join(group)
            return pd.DataFrame(self.finish(tuple(merged.iloc[0])), columns=self.result.names)

        states = df.mapInPandas(fill, self.state)
        n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        while n > fan_in:
            n = -(-n // fan_in)
            states = states.withColumn("_g", F.pmod(F.spark_partition_id(), F.lit(n))).groupBy("_g").applyInPandas(join, self.state)
        return states.withColumn("_g", F.lit(0)).groupBy("_g").applyInPandas(close, self.result)


def sgd_aggregate(dims: int, task: str = "svm", alpha: float = 1 / 1024, start: list[float] | None = None) -> Aggregate:
    """Descent by single examples inside each task, models averaged on merge; state: weights and examples seen."""

    def step(state, frame):
        w, seen = np.array(state[0], float), state[1]
        for y, feats in zip(frame["label"], frame["feats"], strict=True):
            idx = np.array([e["idx"] for e in feats], int)
            val = np.array([e["val"] for e in feats], float)
            d = float(w[idx] @ val) if len(idx) else 0.0
            c = {"svm": -y if y * d < 1 else 0.0, "lr": -y / (1 + np.exp(min(y * d, 700))), "ls": d - y}[task]
            w[idx] -= alpha * c * val
        return (w.tolist(), int(seen + len(frame)))

    def merge(a, b):
        n = a[1] + b[1]
        return ((np.array(a[0]) * a[1] + np.array(b[0]) * b[1]) / n).tolist() if n else a[0], int(n)

    state = T.StructType([T.StructField("w", T.ArrayType(T.DoubleType())), T.StructField("seen", T.LongType())])
    result = T.StructType([T.StructField("idx", T.LongType()), T.StructField("w", T.DoubleType())])
    return Aggregate(lambda: (start or [0.0] * dims, 0), step, merge, lambda s: [(i, float(x)) for i, x in enumerate(s[0])], state, result)


def count_min_aggregate(depth: int = 4, width: int = 4096, seed: int = 42) -> Aggregate:
    """Count-min sketch as an aggregate; merge adds cell by cell."""

    def places(idx: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            mixed = (idx.astype(np.uint64)[:, None] + np.arange(1, depth + 1, dtype=np.uint64) * np.uint64(seed | 1)) * np.uint64(0x9E3779B97F4A7C15)
            return ((mixed ^ (mixed >> np.uint64(32))) % np.uint64(width)).astype(int)

    def add(state, frame):
        cells = np.array(state[0]).reshape(depth, width)
        at = places(frame["idx"].to_numpy())
        for row in range(depth):
            np.add.at(cells[row], at[:, row], 1)
        return (cells.ravel().tolist(),)

    state = T.StructType([T.StructField("cells", T.ArrayType(T.LongType()))])
    result = T.StructType([T.StructField("row", T.IntegerType()), T.StructField("bucket", T.IntegerType()), T.StructField("n", T.LongType())])
    rows = lambda s: [(i // width, i % width, int(x)) for i, x in enumerate(s[0]) if x]
    return Aggregate(lambda: ([0] * (depth * width),), add, lambda a, b: ((np.array(a[0]) + np.array(b[0])).tolist(),), rows, state, result)


class CoAccessGroups:
    """Table function: ``SELECT * FROM co_access_groups(TABLE(patterns) WITH SINGLE PARTITION)`` over (pattern, m, rho)."""

    def __init__(self) -> None:
        self.rows: list[tuple[list[int], int]] = []
        self.rho = 10.0

    def eval(self, row: Any) -> None:
        self.rows.append((list(row["pattern"]), row["m"]))
        self.rho = float(row["rho"])

    def terminate(self):
        groups, _ = merge_patterns(sorted(self.rows), self.rho)
        for g in groups.values():
            if len(g) > 1:
                for m in g:
                    yield m, min(g)


class WordGrams:
    """Table function: the n-grams of a text's lower-case ASCII words."""

    def eval(self, text: str, n: int):
        import re

        words = re.findall("[a-z]+", (text or "").lower())
        for i in range(len(words) - n + 1):
            yield i, " ".join(words[i : i + n])


def hinge(dot: pd.Series, y: pd.Series) -> pd.Series:
    return np.maximum(0.0, 1.0 - y * dot)


def mean_hinge(dot: pd.Series, y: pd.Series) -> float:
    return float(np.maximum(0.0, 1.0 - y * dot).mean())


def register(spark: SparkSession) -> None:
    """Names for SQL text: hinge, mean_hinge, logloss, access_cost, co_access_groups, word_grams."""
    spark.udf.register("hinge", F.pandas_udf(hinge, "double"))
    spark.udf.register("mean_hinge", F.pandas_udf(mean_hinge, "double"))
    spark.udtf.register("co_access_groups", F.udtf(CoAccessGroups, returnType="idx: bigint, key: bigint"))
    spark.udtf.register("word_grams", F.udtf(WordGrams, returnType="pos: int, gram: string"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION logloss(dot DOUBLE, y DOUBLE) RETURNS DOUBLE RETURN greatest(0D, -y * dot) + log1p(exp(-abs(y * dot)))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION access_cost(size DOUBLE, t_seek DOUBLE) RETURNS DOUBLE RETURN t_seek + size")
