"""Sessions, table loading and cutting of lineage."""

from __future__ import annotations

import contextlib
import gc
import re
import tempfile
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession


def get_session(app: str = "coaccess", master: str | None = None) -> SparkSession:
    """The active session, or a local one for interactive work."""
    builder = SparkSession.builder.appName(app).config("spark.sql.session.timeZone", "UTC")
    return (builder.master(master) if master else builder).getOrCreate()


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_dir(spark: SparkSession) -> str:
    """The cluster's shared checkpoint folder; a temporary one only for a local master where none is named."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
        if not named and not re.fullmatch(r"local(\[.*\])?", context.master):
            raise ValueError(f"spark.checkpoint.dir: executors of {context.master} need a shared folder; none is named")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))
    return context.getCheckpointDir()


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh folder below the shared checkpoint folder."""
    return f"{checkpoint_dir(spark)}/{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """``df`` computed once and read back from the shared checkpoint folder."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def kept(df: DataFrame, name: str = "kept") -> DataFrame:
    """``df`` as a table below the shared checkpoint folder, for what is made anew in every round of a loop.

    A checkpoint hands on the size that was estimated for its plan, and a join's estimate is the product of its sides: a model
    that is joined with itself in every wave gets an estimate with twice as many digits each time, which ends the driver. A
    table's size is that of its files.
    """
    return kept_at(df, scratch_path(df.sparkSession, name))


def kept_at(df: DataFrame, path: str) -> DataFrame:
    """``kept`` in a folder that the caller names, who can so remove it."""
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def forget(df: DataFrame) -> None:
    """Delete the folder of a ``kept`` table that nothing reads any more."""
    if files := df.inputFiles():
        remove(df.sparkSession, files[0].rpartition("/")[0])


@contextlib.contextmanager
def settings(spark: SparkSession, **conf: object):
    """SQL settings for what runs inside; names with ``__`` for dots. The old ones come back afterwards."""
    names = {k.replace("__", "."): str(v) for k, v in conf.items()}
    before = {k: spark.conf.get(k, None) for k in names}
    for k, v in names.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder wherever Spark can write one."""
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def _filled(array, items):
    for i, item in enumerate(items):
        array[i] = item
    return array


def release(spark: SparkSession) -> None:
    """Hand back what finished steps have left in the driver.

    A collection lets Spark's cleaner drop broadcasts, shuffles and checkpoints that no frame names any more; by itself it
    waits for half an hour or a full heap. Then the C allocator returns the pages that many short-lived threads have left
    half empty. Results do not depend on it.
    """
    gc.collect()
    jvm, gateway = spark.sparkContext._jvm, spark.sparkContext._gateway
    jvm.System.gc()
    array = lambda kind, *items: _filled(gateway.new_array(kind, len(items)), items)
    of = jvm.java.lang.Class.forName
    signature = array(jvm.Class, *map(of, ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")))
    call = of("javax.management.MBeanServerConnection").getMethod("invoke", signature)
    command = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
    beans = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
    try:
        call.invoke(beans, array(jvm.Object, command, "systemTrimNativeHeap", array(jvm.Object), array(jvm.String)))
    except Py4JJavaError:
        pass  # this JVM, or this platform's allocator, has no such command
