"""Readers and writers around the engine's tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from coaccess.schemas import CELLS


def read_libsvm(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(cells, labels) of sparse-vector text: ``label idx:val idx:val ...``; blank lines and '#' comments are skipped."""
    lines = spark.read.text(path).withColumn("ex_id", F.monotonically_increasing_id())
    parts = lines.select("ex_id", F.split(F.trim(F.regexp_replace("value", "#.*", "")), r"\s+").alias("p")).where(F.col("p")[0] != "")
    labels = parts.select("ex_id", F.expr("try_cast(p[0] as double)").alias("label"))
    pair = parts.select("ex_id", F.explode(F.slice("p", 2, F.greatest(F.size("p") - 1, F.lit(0)))).alias("e")).select("ex_id", F.split("e", ":").alias("e"))
    cells = pair.select("ex_id", F.expr("try_cast(e[0] as bigint)").alias("idx"), F.expr("try_cast(e[1] as double)").alias("val"))
    return clean_cells(cells), labels


def write_libsvm(cells: DataFrame, labels: DataFrame, path: str) -> None:
    feats = cells.groupBy("ex_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("idx", "val"))), lambda e: F.concat_ws(":", e["idx"], e["val"])), " ").alias("f"))
    labels.join(feats, "ex_id", "left").select(F.concat_ws(" ", F.col("label").cast("string"), "f").alias("value")).write.mode("overwrite").text(path)


def read_table(spark: SparkSession, path: str, kind: str, schema: T.StructType) -> DataFrame:
    """CSV, JSON lines, ORC or Parquet under a declared schema."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)


def write_table(df: DataFrame, path: str, kind: str = "parquet", by: list[str] | None = None) -> None:
    writer = df.write.mode("overwrite").format(kind)
    if kind == "csv":
        writer = writer.option("header", True)
    (writer.partitionBy(*by) if by else writer).save(path)


def clean_cells(cells: DataFrame) -> DataFrame:
    """Cell form: no nulls, one row per (example, index), no zeros."""
    rows = cells.select(*[F.col(f.name).cast(f.dataType).alias(f.name) for f in CELLS]).where("ex_id is not null and idx is not null and val is not null")
    return rows.groupBy("ex_id", "idx").agg(F.sum("val").alias("val")).where("val != 0")


def to_rows(cells: DataFrame, labels: DataFrame) -> DataFrame:
    """Row form: one row per example with its sorted entries; examples without features keep an empty array."""
    feats = cells.groupBy("ex_id").agg(F.sort_array(F.collect_list(F.struct("idx", "val"))).alias("feats"))
    empty = F.expr("cast(array() as array<struct<idx:bigint,val:double>>)")
    return labels.join(feats, "ex_id", "left").select("ex_id", "label", F.coalesce("feats", empty).alias("feats"))


def to_cells(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    return rows.select("ex_id", F.explode("feats").alias("e")).select("ex_id", "e.idx", "e.val"), rows.select("ex_id", "label")


def stream_events(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """File stream over one table of a folder, with a timestamp that takes a watermark."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", f"{name}*.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))
