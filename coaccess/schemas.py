"""Declared schemas of the engine's tables, and a check at the entry of public functions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

ENTRY = T.StructType([T.StructField("idx", T.LongType()), T.StructField("val", T.DoubleType())])
MEMBER = T.StructType([T.StructField("idx", T.LongType()), T.StructField("w", T.DoubleType())])
CELLS = T.StructType([T.StructField("ex_id", T.LongType()), T.StructField("idx", T.LongType()), T.StructField("val", T.DoubleType())])
LABELS = T.StructType([T.StructField("ex_id", T.LongType()), T.StructField("label", T.DoubleType())])
ROWS = T.StructType([T.StructField("ex_id", T.LongType()), T.StructField("label", T.DoubleType()), T.StructField("feats", T.ArrayType(ENTRY))])
RATINGS = T.StructType([T.StructField("row_id", T.LongType()), T.StructField("col_id", T.LongType()), T.StructField("rating", T.DoubleType())])
MODEL = T.StructType([T.StructField("idx", T.LongType()), T.StructField("w", T.DoubleType())])
INDEX_MAP = T.StructType([T.StructField("idx", T.LongType()), T.StructField("key", T.LongType())])
STORE = T.StructType([T.StructField("key", T.LongType()), T.StructField("members", T.ArrayType(MEMBER))])
TRACE = T.StructType([T.StructField("step", T.LongType()), T.StructField("worker", T.IntegerType()), T.StructField("key", T.LongType()), T.StructField("bytes", T.LongType())])
METRICS = T.StructType(
    [
        T.StructField("run", T.StringType()), T.StructField("method", T.StringType()), T.StructField("threads", T.IntegerType()),
        T.StructField("epoch", T.IntegerType()), T.StructField("loss", T.DoubleType()), T.StructField("secs", T.DoubleType()),
        T.StructField("gets", T.LongType()), T.StructField("refreshes", T.LongType()), T.StructField("puts", T.LongType()), T.StructField("pushes", T.LongType()),
    ]
)


def check(df: DataFrame, expected: T.StructType, what: str) -> DataFrame:
    """``df`` with the expected columns only; ValueError names what is missing or of another type."""
    found = {f.name: f.dataType.simpleString() for f in df.schema}
    wrong = [f"{f.name} {f.dataType.simpleString()}" for f in expected if found.get(f.name) != f.dataType.simpleString()]
    if wrong:
        raise ValueError(f"{what}: expected {', '.join(wrong)}; found {df.schema.simpleString()}")
    return df.select(*expected.names)
