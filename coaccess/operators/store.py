"""The model as a versioned key/payload table: reads by distinct key, deltas appended and compacted."""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from coaccess.operators.partition import keyed
from coaccess.session import remove


def to_singleton_store(model: DataFrame) -> DataFrame:
    """One key for each entry."""
    return model.select(F.col("idx").alias("key"), F.array(F.struct("idx", "w")).alias("members"))


def to_composite_store(model: DataFrame, index_map: DataFrame | None) -> DataFrame:
    """Entries of a group under one key, members sorted by index."""
    return keyed(model, index_map).groupBy("key").agg(F.sort_array(F.collect_list(F.struct("idx", "w"))).alias("members"))


def from_store(store: DataFrame) -> DataFrame:
    return store.select(F.explode("members").alias("m")).select("m.idx", "m.w")


def as_maps(store: DataFrame) -> DataFrame:
    return store.select("key", F.map_from_entries("members").alias("members"))


def multi_get(store: DataFrame | KeyedTable, keys: DataFrame) -> DataFrame:
    """Payloads of the distinct ``keys``: one mega-request instead of one for each use (a semi join asks for each once)."""
    if isinstance(store, KeyedTable):
        return store.get(keys)
    return store.join(keys.select("key"), "key", "left_semi")


def add_to_store(store: DataFrame, delta: DataFrame, start: float = 0.0) -> DataFrame:
    """``store`` with ``delta`` (key, idx, w) added inside the rows of its keys; new members begin at ``start``."""
    added = delta.groupBy("key").agg(F.collect_list(F.struct("idx", "w")).alias("_d"))
    return with_added(store.join(added, "key", "full"), start).select("key", "members")


def with_added(rows: DataFrame, start: float = 0.0) -> DataFrame:
    """``rows`` (key, members, _d: what to add, either may be null, and any more) with both in ``members``."""
    none = "cast(array() as array<struct<idx:bigint,w:double>>)"  # text: a wave builds its plan faster than from columns
    rows = rows.withColumns({"_m": F.expr(f"coalesce(members, {none})"), "_d": F.expr(f"coalesce(_d, {none})")})
    rows = rows.withColumns({"_old": F.expr("map_from_entries(_m)"), "_new": F.expr("map_from_entries(_d)")})
    kept = "transform(_m, m -> struct(m.idx as idx, m.w + coalesce(element_at(_new, m.idx), 0.0D) as w))"
    fresh = f"transform(filter(_d, d -> not map_contains_key(_old, d.idx)), d -> struct(d.idx as idx, double('{start!r}') + d.w as w))"
    return rows.withColumn("members", F.expr(f"sort_array(concat({kept}, {fresh}))")).drop("_m", "_d", "_old", "_new")


def model_bytes(store: DataFrame, bytes_per_entry: int = 12) -> DataFrame:
    return store.agg(F.count(F.lit(1)).alias("keys"), F.sum(F.size("members")).alias("entries"), (F.sum(F.size("members")) * bytes_per_entry).alias("bytes"))


def shard(store: DataFrame, n: int) -> DataFrame:
    return store.repartition(n, "key")


def range_shards(model: DataFrame, n: int) -> DataFrame:
    """Ranges of indices, as a parameter server deals them."""
    return model.repartitionByRange(n, "idx")


def save_bucketed(store: DataFrame, table: str, buckets: int, path: str | None = None) -> DataFrame:
    """Store bucketed by key, one file a bucket: a join on the key then moves no payload."""
    writer = store.repartition(buckets, "key").write.mode("overwrite").bucketBy(buckets, "key").sortBy("key")
    (writer.option("path", path) if path else writer).saveAsTable(table)
    return store.sparkSession.table(table)


def save_by(df: DataFrame, column: str, buckets: int, path: str, parts: tuple[str, ...] = ()) -> str:
    """``df`` as a table below ``path``, bucketed by ``column`` in folders by ``parts``; its name. Each task writes what it has."""
    name = f"coaccess_{uuid.uuid4().hex}"
    writer = df.write.partitionBy(*parts) if parts else df.write
    writer.bucketBy(buckets, column).option("path", path).saveAsTable(name)
    return name


def forget_table(spark: SparkSession, name: str, path: str) -> None:
    """Name and files of a table of ``save_by``."""
    spark.sql(f"DROP TABLE IF EXISTS {name}")
    remove(spark, path)


@dataclass
class KeyedTable:
    """A composite store on disk: one table bucketed by key, with a folder for the base and one for each later put.

    A put writes changed keys only; of a key's payloads the newest counts. A read first takes the distinct keys asked for out
    of base and changes, then the newest of each. Both are bucketed alike, so a read shuffles neither, and nothing at all where
    the keys asked for are bucketed too. ``compact`` makes a new base and removes the old files. What differs between puts
    stands in folder names, so that Spark compiles a wave's steps once. ``root`` may be on a memory file system.
    """

    spark: SparkSession
    root: str
    buckets: int
    version: int = 0
    table: str = ""
    place: str = ""
    changed: list[int] = field(default_factory=list)

    @classmethod
    def create(cls, store: DataFrame, root: str, buckets: int | None = None) -> KeyedTable:
        spark = store.sparkSession
        made = cls(spark, root, buckets or int(spark.conf.get("spark.sql.shuffle.partitions")))
        made._base(store.repartition(made.buckets, "key"))
        return made

    def _base(self, store: DataFrame) -> None:
        old, place = (self.table, self.place), f"{self.root}/base={self.version}-{uuid.uuid4().hex}"
        rows = store.select("key", "members", F.lit(None).cast("long").alias("writers"), F.lit(self.version).cast("long").alias("version"))
        self.table, self.place, self.changed = save_by(rows, "key", self.buckets, place, ("version",)), place, []
        if old[0]:
            forget_table(self.spark, *old)

    def rows(self, keys: DataFrame | None = None) -> DataFrame:
        """``key, members`` as of now, of all keys or of the distinct ``keys``."""
        every = self.spark.table(self.table)
        if keys is not None:  # the table is streamed past the keys of its bucket, and so not sorted
            every = multi_get(every, keys.hint("shuffle_hash"))
        if not self.changed:
            return every.select("key", "members")
        return every.groupBy("key").agg(F.max_by("members", "version").alias("members"))

    def get(self, keys: DataFrame) -> DataFrame:
        return self.rows(keys)

    def put(self, payloads: DataFrame, dealt: bool = False) -> tuple[int, int]:
        """Write ``payloads`` (key, members, writers: how many batches changed the key); keys and writers that were written.

        ``dealt``: they come by bucket already, as what was joined with a read does.
        """
        self.version += 1
        rows = payloads.select("key", "members", F.col("writers").cast("long"))
        rows = rows if dealt else rows.repartition(self.buckets, "key")
        written = Observation()  # counted by the tasks that write, so nothing is read back
        rows = rows.observe(written, F.count(F.lit(1)).alias("keys"), F.sum("writers").alias("writers"))
        name = save_by(rows, "key", self.buckets, f"{self.place}/version={self.version}")
        self.spark.sql(f"DROP TABLE {name}")  # the files stay and become a part of the store
        self.spark.sql(f"ALTER TABLE {self.table} ADD PARTITION (version = {self.version})")
        self.changed.append(self.version)
        return int(written.get["keys"]), int(written.get["writers"] or 0)

    def compact(self) -> None:
        if self.changed:
            self._base(self.rows())

    def drop(self) -> None:
        """Forget the table's name; its files stay below ``root``."""
        self.spark.sql(f"DROP TABLE IF EXISTS {self.table}")


@dataclass
class ModelTable:
    """A model below ``root``: a base and delta folders, both named by version; a pointer file says which count.

    Writing a delta never rewrites the base, two writers of one version leave one result (the folder is replaced),
    and any version that has not been compacted away can be opened again. ``root`` may be on a memory file system.
    """

    spark: SparkSession
    root: str
    base: int = 0
    deltas: list[int] = field(default_factory=list)

    @classmethod
    def create(cls, model: DataFrame, root: str) -> ModelTable:
        model.write.mode("overwrite").parquet(f"{root}/base={0}")
        table = cls(model.sparkSession, root)
        table._point()
        return table

    @classmethod
    def open(cls, spark: SparkSession, root: str, version: int | None = None) -> ModelTable:
        state = json.loads(spark.read.text(f"{root}/pointer", wholetext=True).first()[0])
        deltas = [v for v in state["deltas"] if version is None or v <= version]
        if version is not None and version < state["base"]:
            raise ValueError(f"version: {version} was compacted into {state['base']}")
        return cls(spark, root, state["base"], deltas)

    @property
    def version(self) -> int:
        return self.deltas[-1] if self.deltas else self.base

    def _point(self) -> None:
        text = json.dumps({"base": self.base, "deltas": self.deltas})
        self.spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.root}/pointer")

    def put_delta(self, delta: DataFrame, version: int | None = None) -> int:
        """Add ``delta`` (idx, w): additions commute, so concurrent writers need no order."""
        version = self.version + 1 if version is None else version
        if version <= self.version:
            return self.version  # a replayed batch changes nothing
        delta.write.mode("overwrite").parquet(f"{self.root}/delta={version}")
        self.deltas.append(version)
        self._point()
        return version

    def read(self, ids: DataFrame | None = None) -> DataFrame:
        """The model, or its entries for the distinct ``ids`` (column idx), taken out of base and deltas before they are summed."""
        asked = (lambda df: df) if ids is None else (lambda df: df.join(ids.select("idx").distinct(), "idx", "left_semi"))
        out = asked(self.spark.read.schema("idx long, w double").parquet(f"{self.root}/base={self.base}"))
        for v in self.deltas:
            out = out.unionByName(asked(self.spark.read.schema("idx long, w double").parquet(f"{self.root}/delta={v}")))
        return out.groupBy("idx").agg(F.sum("w").alias("w")) if self.deltas else out

    def compact(self) -> None:
        """Base and deltas as a new base."""
        version = self.version
        if self.deltas:
            self.read().write.mode("overwrite").parquet(f"{self.root}/base={version}")
            self.base, self.deltas = version, []
            self._point()
