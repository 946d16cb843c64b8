"""What several corpus operators share: Arrow maps that keep foreign columns, and checkpoints."""

from __future__ import annotations

import ctypes
import re
import tempfile
import uuid

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from coaccess import session

#: Rows, and bytes of input text, of one Arrow batch that are worked on together; bound what a task holds.
CHUNK, CHUNK_BYTES = 1024, 8 << 20


_KEPT: dict = {}


def kept(key, make):
    """What a Python worker keeps from task to task, made once: the tables of one operator at a time.

    Workers are reused by whatever runs next, so another operator's tables would stay in an executor's memory for good.
    """
    if key not in _KEPT:
        _KEPT.clear()
        _KEPT[key] = make()
    return _KEPT[key]


def handing_back(run):
    """``run`` for mapInArrow, after which the worker returns what its allocators hold unused.

    Workers are reused, and idle ones stay beside those that work; without this each keeps the peak of all its tasks.
    """

    def whole(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # the GNU library's
            if trim:
                trim(0)

    return whole


def without(df: DataFrame, names) -> DataFrame:
    """Drop the columns of ``df`` whose names clash with ``names`` (case is ignored, as Spark does)."""
    low = {n.lower() for n in names}
    return df.select(*[df[f"`{c}`"] for c in df.columns if c.lower() not in low])


def shielded(df: DataFrame, names) -> tuple[DataFrame, dict[str, str]]:
    """``df`` with its columns of these ``names`` (case is ignored) put aside, and the renames that bring them back."""
    low = {n.lower() for n in names}
    aside = {c: f"_own_{c}" for c in df.columns if c.lower() in low}
    return df.withColumnsRenamed(aside), {new: old for old, new in aside.items()}


def chunks(batch: pa.RecordBatch, column: str):
    """(first row, rows) of successive parts of ``batch`` within both bounds; a longer text is a part of its own."""
    values = batch.column(batch.schema.get_field_index(column))
    sized = pa.types.is_string(values.type) or pa.types.is_binary(values.type) or pa.types.is_large_string(values.type)
    sizes = pc.fill_null(pc.binary_length(values), 0).to_pylist() if sized else [0] * batch.num_rows
    first, held = 0, 0
    for i, size in enumerate(sizes):
        if i > first and (i - first == CHUNK or held + size > CHUNK_BYTES):
            yield first, i - first
            first, held = i, 0
        held += size
    if first < batch.num_rows:
        yield first, batch.num_rows - first


def append_columns(df: DataFrame, inputs: list[str], fields: list[T.StructField], start) -> DataFrame:
    """``df`` with ``fields`` appended, computed chunk by chunk in Arrow.

    ``start()`` runs once per task and gives ``f(*arrays) -> list of arrays``. Columns of ``df``
    that have the name of a new field are replaced; all others pass through untouched.
    """
    names = [f.name.lower() for f in fields]
    kept = [c for c in df.columns if c.lower() not in names]
    schema = T.StructType([df.schema[c] for c in kept] + list(fields))
    lookup = {c.lower(): c for c in df.columns}
    wanted = [lookup[c.lower()] for c in inputs]

    def run(batches):
        compute = start()
        for batch in batches:
            for at, rows in chunks(batch, wanted[0]):
                part = batch.slice(at, rows)
                made = compute(*[part.column(part.schema.get_field_index(c)) for c in wanted])
                yield pa.RecordBatch.from_arrays(
                    [part.column(part.schema.get_field_index(c)) for c in kept] + made, names=[f.name for f in schema]
                )

    return df.mapInArrow(handing_back(run), schema)


def ensure_checkpoints(spark: SparkSession) -> None:
    """Take the cluster's checkpoint folder; set one only for a local master where the session names none."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
        if not folder and not re.fullmatch(r"local(\[.*\])?", context.master):
            raise ValueError(f"spark.checkpoint.dir: executors of {context.master} need a shared folder; none is named")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoints-"))


def release(spark: SparkSession) -> None:
    """Hand back what finished steps have left in the driver and in the executors.

    An executor's heap stays as large as the largest step made it, and the Python workers of the next step stand beside it. So
    as many small tasks as there are cores ask for a collection, after which the heap shrinks to what is in use.
    Results do not depend on it, nor on whether every executor got a task.
    """
    session.release(spark)
    tasks = spark.sparkContext.defaultParallelism
    collected = F.java_method(F.lit("java.lang.System"), F.lit("gc"))
    spark.range(0, tasks, 1, tasks).select(collected.alias("gc")).write.format("noop").mode("overwrite").save()


def cut(df: DataFrame) -> DataFrame:
    """``df`` computed once and read back from the shared checkpoint folder."""
    ensure_checkpoints(df.sparkSession)
    return df.checkpoint(eager=True)


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh folder below the shared checkpoint folder for a written table."""
    ensure_checkpoints(spark)
    return f"{spark.sparkContext.getCheckpointDir()}/{name}-{uuid.uuid4().hex}"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder, for tables too large for the wider checkpoint format."""
    path = scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Bits of the table that ``possible_members`` looks into (4 KB a row): its size never depends on the data.
MEMBER_BITS, ROW_BITS = 1 << 23, 1 << 15


def member_table(ids: DataFrame) -> DataFrame:
    """One bit for each hash value among ``ids`` (column id), in at most 256 rows of 4 KB."""
    place = F.pmod(F.xxhash64("id"), F.lit(MEMBER_BITS))
    rows = ids.where("id is not null").select((place / ROW_BITS).cast("long").alias("_row"), (place % ROW_BITS).cast("long").alias("_bit"))
    return rows.groupBy("_row").agg(F.bitmap_construct_agg("_bit").alias("_bits"))


def possible_members(df: DataFrame, key: str, table: DataFrame) -> DataFrame:
    """``df`` with ``_maybe``: false only where ``key`` is surely not among the ids of ``table``."""
    place = F.pmod(F.xxhash64(F.col(key).cast("long")), F.lit(MEMBER_BITS))
    df = df.withColumns({"_row": (place / ROW_BITS).cast("long"), "_bit": (place % ROW_BITS).cast("int")})
    df = df.join(F.broadcast(table), "_row", "left")
    byte = F.conv(F.hex(F.substring(F.col("_bits"), (F.col("_bit") / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    bit = F.expr("shiftright(coalesce(_byte, 0), _bit % 8) % 2 = 1")
    return df.withColumn("_byte", byte).withColumn("_maybe", bit).drop("_row", "_bit", "_bits", "_byte")


def smallest_by_hash(rows: DataFrame, group: str, key: str, most: int, counts: DataFrame) -> DataFrame:
    """Of each ``group`` the ``most`` distinct keys of smallest hash, as ``_key, _group``.

    ``counts`` (_group, _n: about how many distinct keys) sets a bound on the hash that twice ``most`` keys and a few more are
    expected to pass. So one filter leaves a bounded number of keys, and no task meets all keys of a large group.
    """
    place = F.pmod(F.xxhash64("_key"), F.lit(1 << 52)) / float(1 << 52)
    passed = (2.0 * most + 64) / F.col("_n")
    some = rows.select(F.col(key).alias("_key"), F.col(group).alias("_group")).join(F.broadcast(counts), "_group").where(place < passed)  # a row for each group
    first = Window.partitionBy("_group").orderBy(F.xxhash64("_key"), "_key")
    some = some.select("_key", "_group").distinct()
    return some.withColumn("_n", F.row_number().over(first)).where(F.col("_n") <= most).select("_key", "_group")


def keep_listed(df: DataFrame, key: str, ids: DataFrame, listed: bool = True, table: DataFrame | None = None) -> DataFrame:
    """Rows of ``df`` whose ``key`` is among ``ids`` (or is not); only possible members are shuffled."""
    marked = possible_members(df, key, member_table(ids) if table is None else table)
    ids = ids.select(F.col("id").alias("_id")).distinct().hint("shuffle_hash")
    exact = marked.where("_maybe").join(ids, F.col(key) == F.col("_id"), "left_semi" if listed else "left_anti")
    return (exact if listed else exact.unionByName(marked.where("not _maybe"))).drop("_maybe")
