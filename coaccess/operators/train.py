"""Trainers: batch gradient, waves of mini-batches over per-index or composite keys, ablations, averaging.

A wave is what T workers do at the same time: T batches read one version of the model, their deltas are added, and
the next wave sees the sum. T = 1 is serial mini-batch descent; T * B >= N is batch gradient descent.
"""

from __future__ import annotations

import math
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from coaccess.functions.losses import coefficient, loss, step_size
from coaccess.operators.access import bucket_of, key_directory, map_examples, request_ladder, schedule, uses
from coaccess.operators.partition import build_index_map, keyed
from coaccess.operators.store import KeyedTable, add_to_store, forget_table, from_store, multi_get, save_by, to_composite_store, with_added
from coaccess.plans.planner import fits_broadcast
from coaccess.schemas import CELLS, LABELS, METRICS, check
from coaccess.session import cut, forget, kept, release, remove, scratch_path, settings


def dots(cells: DataFrame, model: DataFrame, start: float = 0.0) -> DataFrame:
    """``ex_id, dot``: full dot-products; an index that the model lacks has the start value."""
    rows = cells.join(model, "idx", "left")
    return rows.groupBy("ex_id").agg(F.sum(F.col("val") * F.coalesce("w", F.lit(start))).alias("dot"))


def partial_dots(mapped: DataFrame, store: DataFrame, start: float = 0.0) -> DataFrame:
    """``ex_id, key, part, seen``: what one key adds to an example, computed inside the row."""
    rows = mapped.join(store, "key", "left").withColumn("_m", F.map_from_entries(F.coalesce("members", F.expr("cast(array() as array<struct<idx:bigint,w:double>>)"))))
    part = F.aggregate("entries", F.lit(0.0), lambda acc, e: acc + e["val"] * F.coalesce(F.element_at(F.col("_m"), e["idx"]), F.lit(start)))
    return rows.select("ex_id", "key", part.alias("part"))


def running_dots(partials: DataFrame, mapped: DataFrame) -> DataFrame:
    """``ex_id, dot, seen, need``: an example is complete when all its keys have been seen."""
    need = mapped.groupBy("ex_id").agg(F.count(F.lit(1)).cast("int").alias("need"))
    seen = partials.groupBy("ex_id").agg(F.sum("part").alias("dot"), F.count(F.lit(1)).cast("int").alias("seen"))
    return need.join(seen, "ex_id", "left").select("ex_id", F.coalesce("dot", F.lit(0.0)).alias("dot"), F.coalesce("seen", F.lit(0)).alias("seen"), "need")


def dense_dots(rows: DataFrame, a: str, b: str) -> DataFrame:
    return rows.withColumn("dot", F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda acc, x: acc + x))


def objective(cells: DataFrame, labels: DataFrame, model: DataFrame, task: str, start: float = 0.0, l2: float = 0.0) -> DataFrame:
    """One row ``loss``: the sum over all examples, those without features too, and the ridge term if any."""
    rows = labels.join(dots(cells, model, start), "ex_id", "left").withColumn("dot", F.coalesce("dot", F.lit(0.0)))
    total = rows.agg(F.sum(loss(task, F.col("dot"), F.col("label"))).alias("loss"))
    if not l2:
        return total
    ridge = model.agg(F.sum(F.col("w") * F.col("w")).alias("q"))
    return total.crossJoin(ridge).select((F.col("loss") + 0.5 * l2 * F.coalesce("q", F.lit(0.0))).alias("loss"))  # one row each


def gradient(cells: DataFrame, labels: DataFrame, model: DataFrame, task: str, start: float = 0.0, by: list[str] | None = None) -> DataFrame:
    """``idx, g`` summed over examples (and by columns of ``labels``): only scalars travel by example."""
    by = by or []
    rows = dots(cells.join(labels.select("ex_id"), "ex_id", "left_semi"), model, start).join(labels, "ex_id")
    rows = rows.withColumn("c", coefficient(task, F.col("dot"), F.col("label"))).where("c != 0").select("ex_id", "c", *by)
    return cells.join(rows, "ex_id").groupBy(*by, "idx").agg(F.sum(F.col("c") * F.col("val")).alias("g"))


def apply_delta(model: DataFrame, delta: DataFrame, start: float = 0.0) -> DataFrame:
    """Re-read and add: the only kind of write, so concurrent deltas commute."""
    both = model.join(delta.withColumnRenamed("w", "_d"), "idx", "full")
    return both.select("idx", (F.coalesce("w", F.lit(start)) + F.coalesce("_d", F.lit(0.0))).alias("w"))


def wave_step(cells, labels, plan, model, task, alpha, wave, start=0.0, l2=0.0, reduce="sum") -> DataFrame:
    """Model after one wave."""
    rows = labels.join(plan.where(F.col("wave") == wave).select("ex_id", "batch"), "ex_id")
    by = ["batch"] if reduce == "mean" else []
    g = gradient(cells, rows, model, task, start, by)
    if reduce == "mean":
        n = rows.groupBy("batch").agg(F.count(F.lit(1)).alias("_n"))
        g = g.join(n, "batch").groupBy("idx").agg(F.sum(F.col("g") / F.col("_n")).alias("g"))
    if l2:
        g = g.join(model, "idx", "left").select("idx", (F.col("g") + l2 * F.coalesce("w", F.lit(start))).alias("g"))
    return apply_delta(model, g.select("idx", (-alpha * F.col("g")).alias("w")), start)


def co_access_wave(directory, labels, plan, store, task, alpha, wave, start=0.0, l2=0.0, reduce="sum", share=True) -> DataFrame:
    """Composite store after one wave, from the key directory of the epoch.

    Every key of the wave is read once for all batches (``share``) or once for each batch that asks for it; each key adds
    its partial dot-product to the examples of its postings, complete examples give coefficients, and these go back
    through the same postings to one delta for each key. Only what a key holds is ever joined with it.
    """
    asked = directory.where(F.col("wave") == wave)
    payload = multi_get(store, asked)
    mapped = asked.select("batch", "key", F.explode("postings").alias("p")).select("batch", "key", "p.ex_id", "p.entries")
    if share:
        partials = partial_dots(mapped, payload, start)
    else:
        own = asked.select("batch", "key").join(store, "key", "left").select(F.struct("batch", "key").alias("key"), "members")
        partials = partial_dots(mapped.withColumn("key", F.struct("batch", "key")), own, start)
    done = running_dots(partials, mapped).where("seen = need").select("ex_id", "dot")
    c = done.join(labels, "ex_id").withColumn("c", coefficient(task, F.col("dot"), F.col("label"))).where("c != 0").select("ex_id", "c")
    by = ["batch"] if reduce == "mean" else []
    back = mapped.join(c, "ex_id").select("batch", "key", "c", F.explode("entries").alias("e"))
    g = back.groupBy(*by, "key", F.col("e.idx").alias("idx")).agg(F.sum(F.col("c") * F.col("e.val")).alias("g"))
    if reduce == "mean":
        n = labels.join(plan.where(F.col("wave") == wave), "ex_id").groupBy("batch").agg(F.count(F.lit(1)).alias("_n"))
        g = g.join(n, "batch").groupBy("key", "idx").agg(F.sum(F.col("g") / F.col("_n")).alias("g"))
    if l2:
        g = g.join(from_store(payload), "idx", "left").select("key", "idx", (F.col("g") + l2 * F.coalesce("w", F.lit(start))).alias("g"))
    return add_to_store(store, g.select("key", "idx", (-alpha * F.col("g")).alias("w")), start)


@dataclass
class Epoch:
    """What the waves of one epoch read, on disk by wave: a wave opens its own folder, whatever the number of examples.

    ``rows`` is the key directory (wave, worker, batch, key, postings) or, for per-index access, one row for each non-zero;
    ``examples`` has ex_id, batch, worker, label and, for the directory, ``need``: how many keys make its dot-product complete.
    ``sizes`` has the number of ``rows`` of each wave, ``most`` that of the examples of the largest. With ``buckets``, ``rows``
    comes dealt by wave and bucket of ``key`` and becomes a table bucketed like the model's, which a wave joins without a shuffle.
    """

    rows: DataFrame
    examples: DataFrame
    waves: int
    sizes: dict[int, int]
    most: int = 0
    table: str = ""
    path: str = ""

    @classmethod
    def write(cls, rows: DataFrame, examples: DataFrame, key: str, path: str, buckets: int | None = None) -> Epoch:
        spark = rows.sparkSession
        last, most = examples.groupBy("wave").count().agg(F.max("wave"), F.max("count")).first()
        waves = 0 if last is None else int(last) + 1
        slices = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")) // max(1, waves))

        def dealt(df: DataFrame, by: str, name: str) -> DataFrame:
            df = df.withColumn("wave", F.col("wave").cast("long"))
            df.repartition("wave", F.pmod(F.xxhash64(by), F.lit(slices))).write.partitionBy("wave").parquet(f"{path}/{name}")
            return spark.read.schema(df.schema).parquet(f"{path}/{name}")

        table = save_by(rows.withColumn("wave", F.col("wave").cast("long")), key, buckets, f"{path}/rows", ("wave",)) if buckets else ""
        rows, examples = spark.table(table) if table else dealt(rows, key, "rows"), dealt(examples, "ex_id", "examples")
        sizes = {int(w): n for w, n in rows.groupBy("wave").count().collect()}  # one pair for each wave
        return cls(rows, examples, waves, sizes, int(most or 0), table, path)

    def drop(self) -> None:
        """Forget the table's name and remove the epoch's files."""
        forget_table(self.rows.sparkSession, self.table, self.path)

    def wave(self, number: int) -> tuple[DataFrame, DataFrame]:
        return tuple(df.where(F.col("wave") == number).drop("wave") for df in (self.rows, self.examples))


#: Examples of a wave up to which every task may hold their coefficients (16 bytes each).
HELD_EXAMPLES = 100_000


def sent_back(c: DataFrame, epoch: Epoch) -> DataFrame:
    """Coefficients by example on their way back to the keys; those of a small wave go to every task, and no row of a key moves."""
    return F.broadcast(c) if epoch.most <= HELD_EXAMPLES else c


def spent(**counts: int) -> dict[str, int]:
    return {"gets": 0, "refreshes": 0, "puts": 0, "pushes": 0} | counts


def wave_winners(g: DataFrame) -> DataFrame:
    """Without the read before the write: of a key's writers the last worker's gradient alone."""
    last = g.groupBy("key").agg(F.max("worker").alias("worker"))
    return g.join(last, ["key", "worker"])


def summed_changes(g: DataFrame, examples: DataFrame, alpha: float, reduce: str, l2: float, old: DataFrame, start: float) -> DataFrame:
    """The batches' gradients as one row (key, _d: what to add to its members, writers: how many batches put it) for each key.

    ``old`` (idx, _w) is what was read; the ridge term belongs to an index, not to each batch that touched it. Gradients that come
    dealt by key are not shuffled.
    """
    if reduce == "mean":
        n = examples.groupBy("batch").agg(F.count(F.lit(1)).alias("_n"))
        g = g.join(n, "batch").withColumn("g", F.col("g") / F.col("_n"))
    total = g.groupBy("key", "idx").agg(F.sum("g").alias("g"), F.collect_set("batch").alias("_by"))
    if l2:
        total = total.join(old, "idx", "left").withColumn("g", F.col("g") + l2 * F.coalesce("_w", F.lit(start)))
    writers = F.expr("cast(size(array_distinct(flatten(collect_list(_by)))) as bigint)")
    return total.groupBy("key").agg(F.collect_list(F.struct("idx", (-alpha * F.col("g")).alias("w"))).alias("_d"), writers.alias("writers"))


def stored_composite_wave(epoch: Epoch, number: int, table: KeyedTable, task: str, alpha: float, start=0.0, l2=0.0, reduce="sum", share=True, refresh=True) -> dict[str, int]:
    """One wave of the co-access method on ``table``; returns the store calls that were made.

    The wave's keys are fetched, once for all workers (``share``) or once for each batch; the answers are kept for the
    wave. Each key adds its partial dot-product to the examples of its postings; complete examples send coefficients back
    through the postings. Keys with a delta are read again (``refresh``), added to and put; without the second read the
    payload fetched at the beginning is put with the last worker's delta.
    """
    asked, examples = epoch.wave(number)
    on = ["key"] if share else ["batch", "key"]
    calls = Observation()  # counted by the tasks that fetch
    answers = asked.select(*on).distinct().join(multi_get(table, asked), "key", "left").select(*on, "members").observe(calls, F.count(F.lit(1)).alias("gets"))
    if l2 or not refresh:
        answers = kept(answers, "answers")  # they are needed once more after the gradients
    # key by key: a payload meets all postings of its key in one row, and only scalars by example leave it
    held = "map_from_entries(coalesce(members, cast(array() as array<struct<idx:bigint,w:double>>)))"
    part = f"aggregate(p.entries, 0.0D, (acc, e) -> acc + e.val * coalesce(element_at(_m, e.idx), double('{start!r}')))"
    met = asked.join(answers.hint("shuffle_hash"), on).selectExpr("postings", f"{held} as _m")
    partials = met.selectExpr(f"inline(transform(postings, p -> struct(p.ex_id as ex_id, {part} as part)))")
    dot = partials.groupBy("ex_id").agg(F.expr("sum(part) as dot"), F.expr("count(1) as seen"))
    done = dot.join(examples, "ex_id").where("seen = need")
    c = done.select("ex_id", coefficient(task, F.col("dot"), F.col("label")).alias("c")).where("c != 0")
    mapped = asked.selectExpr("batch", "worker", "key", "inline(postings)")
    back = mapped.join(sent_back(c, epoch), "ex_id").selectExpr("batch", "worker", "key", "c", "inline(entries)")
    g = back.groupBy("batch", "worker", "key", "idx").agg(F.expr("sum(c * val) as g"))
    known = answers.select("key", "members").dropDuplicates(["key"]) if l2 or not refresh else None
    g = g if refresh else wave_winners(kept(g, "gradients"))
    changes = summed_changes(g, examples, alpha, reduce, l2, from_store(known).withColumnRenamed("w", "_w") if l2 else None, start)
    # the second read stands behind the coefficients in the plan, and meets the keys with a delta in the task that has summed it
    current = table.get(asked).hint("shuffle_hash") if refresh else known.where("members is not null")
    changes = kept(with_added(changes.join(current, "key", "left"), start), "changes")
    _, puts = table.put(changes, dealt=True)
    forget(changes)
    gets = int(calls.get["gets"])
    pushes = epoch.sizes.get(number, 0) - gets if share else 0
    return spent(gets=gets, refreshes=puts if refresh else 0, puts=puts, pushes=pushes)


def stored_index_wave(epoch: Epoch, number: int, table: KeyedTable, task: str, alpha: float, start=0.0, l2=0.0, reduce="sum", share=False, refresh=True) -> dict[str, int]:
    """One wave of the per-index baseline: every non-zero is a call of its own, gradients are buffered by batch."""
    asked, examples = epoch.wave(number)
    held = table.get(asked).select("key", F.col("members")[0]["w"].alias("w"))
    calls = Observation()
    # every call's answer is kept for the wave, where its key lies: what follows shuffles scalars by example alone
    answers = asked.join(held.hint("shuffle_hash"), "key", "left").withColumn("w", F.coalesce("w", F.lit(start))).persist()
    dot = answers.observe(calls, F.count(F.lit(1)).alias("gets")).groupBy("ex_id").agg(F.sum(F.col("val") * F.col("w")).alias("dot"))
    c = dot.join(examples.select("ex_id", "label"), "ex_id").withColumn("c", coefficient(task, F.col("dot"), F.col("label"))).where("c != 0").select("ex_id", "c")
    g = answers.join(sent_back(c, epoch), "ex_id").groupBy("batch", "worker", "key").agg(F.sum(F.col("c") * F.col("val")).alias("g"))
    g = g.withColumn("idx", F.col("key"))
    g = g if refresh else wave_winners(kept(g, "gradients"))
    old = answers.groupBy("key").agg(F.first("w").alias("_w"))
    changes = summed_changes(g, examples, alpha, reduce, l2, old.withColumnRenamed("key", "idx"), start)
    members = "transform(_d, d -> struct(d.idx as idx, _w + d.w as w)) as members"
    _, puts = table.put(changes.join(old, "key").selectExpr("key", members, "writers"), dealt=refresh)
    answers.unpersist()
    return spent(gets=int(calls.get["gets"]), puts=puts)


def stale_wave_step(cells, labels, plan, model, task, alpha, wave, index_map=None, start=0.0, finish=None) -> DataFrame:
    """One wave without the read before the write: of a key's writers the last to finish wins with its whole payload.

    ``finish`` orders workers (default: by number). Members that the winner did not change go back to the version read.
    """
    rows = labels.join(plan.where(F.col("wave") == wave).select("ex_id", "worker"), "ex_id")
    g = keyed(gradient(cells, rows, model, task, start, ["worker"]), index_map)
    order = F.col("worker") if finish is None else finish(F.col("worker"))
    last = g.groupBy("key").agg(F.max_by("worker", order).alias("worker"))
    won = g.join(last, ["key", "worker"]).select("idx", (-alpha * F.col("g")).alias("w"))
    return apply_delta(model, won, start)


def empty_model(cells: DataFrame) -> DataFrame:
    return cells.sparkSession.createDataFrame([], "idx long, w double")


def fit_gd(cells, labels, task: str, steps: int, alpha: float, model=None, start=0.0) -> DataFrame:
    """Batch gradient descent: every step sees all examples."""
    model = empty_model(cells) if model is None else model
    for _ in range(steps):
        g = gradient(cells, labels, model, task, start)
        model = kept(apply_delta(model, g.select("idx", (-alpha * F.col("g")).alias("w")), start), "model")
    return model


def fit_averaging(cells, labels, task: str, workers: int, epochs: int, alpha: float, seed: int = 42, start: float = 0.0, model=None, first_epoch: int = 0) -> DataFrame:
    """Independent local models, averaged after each epoch; one full local gradient step is an epoch.

    A run goes on from ``model``, whose epochs before ``first_epoch`` are done.
    """
    model = empty_model(cells) if model is None else model
    for epoch in range(first_epoch, first_epoch + epochs):
        plan = schedule(labels, 1, workers, seed, epoch)
        rows = labels.join(plan.select("ex_id", "worker"), "ex_id")
        local = gradient(cells, rows, model, task, start, ["worker"])
        model = kept(apply_delta(model, local.groupBy("idx").agg((F.sum("g") * (-alpha / workers)).alias("w")), start), "model")
    return model


#: A wave's plan is fixed: its exchanges are few and small, and a filter made in a job of its own costs more than it spares.
WAVE_SETTINGS = {"spark__sql__adaptive__enabled": "false", "spark__sql__optimizer__runtime__bloomFilter__enabled": "false"}
#: Non-zeros of a wave and entries of the model that a task reads, about.
BUCKET_CELLS, BUCKET_ENTRIES = 12_500, 500_000
#: Waves after which the driver hands back what they left: threads, plans and shuffles whose number grows with the waves.
RELEASE_EVERY = 16


@dataclass
class FittedModel:
    """Final model, one metric row per epoch, request counters of an epoch, and the index map in use."""

    model: DataFrame
    metrics: DataFrame
    requests: dict[str, int]
    index_map: DataFrame | None = None


@dataclass
class CoAccessTrainer:
    """Facade over partitioning and wave training.

    ``method``: 'co_access' (composite keys, shared access), 'per_index' (baseline: one get for each non-zero, buffered
    updates), 'gd', 'averaging', 'in_memory'. 'co_access', 'per_index' and 'in_memory' give the same numbers under the
    same configuration and differ in what they do: the first two train on a ``KeyedTable`` below ``store_root`` (default:
    the shared checkpoint folder; '/dev/shm/...' is a memory file system), by composite keys through the key directory or
    one non-zero at a time, and the request counters are the rows that were fetched and written. ``share``, ``refresh`` and
    the index map (``k``) change what runs. The table is compacted every ``compact_every`` waves.
    """

    task: str = "svm"
    method: str = "co_access"
    k: int = 100
    sample_fraction: float = 0.01
    rho: float = 10.0
    sketch: bool = True
    workers: int = 8
    batch_size: int = 64
    step: Callable[[int], float] = field(default_factory=lambda: step_size("constant", 1 / 1024))
    epochs: int = 10
    l2: float = 0.0
    share: bool = True
    refresh: bool = True
    reduce: str = "sum"
    seed: int = 42
    start: float = 0.0
    store_root: str | None = None
    compact_every: int = 16
    rank: int = 8
    broadcast_rows: int = 20_000_000

    def __post_init__(self) -> None:
        for name, options in (("task", ("svm", "lr", "ls", "factor")), ("method", ("co_access", "per_index", "gd", "averaging", "in_memory")), ("reduce", ("sum", "mean"))):
            if getattr(self, name) not in options:
                raise ValueError(f"{name}: one of {options}, not {getattr(self, name)!r}")
        for name in ("workers", "batch_size", "epochs", "compact_every", "rank"):
            if getattr(self, name) < 1:
                raise ValueError(f"{name}: 1 or more, not {getattr(self, name)}")
        if self.task == "factor" and self.method not in ("co_access", "per_index"):
            raise ValueError(f"method: 'co_access' or 'per_index' for factors, not {self.method!r}")

    def partition(self, cells: DataFrame) -> DataFrame:
        return build_index_map(cells, self.k, self.sample_fraction, self.rho, "sketch" if self.sketch else "exact", self.seed)[0]

    def count_requests(self, cells: DataFrame, plan: DataFrame, index_map: DataFrame | None) -> dict[str, int]:
        """Store calls of an epoch as the request ladder foresees them; puts as if every batch changed all that it reads."""
        if self.method == "in_memory":
            return spent()
        ladder = request_ladder(uses(cells, plan, index_map if self.method == "co_access" else None)).first()
        value = lambda k: int(ladder[k] or 0)
        if self.method != "co_access":
            return spent(gets=value("naive"), puts=value("directory"))
        refreshes = value("refreshes") if self.refresh else 0
        gets = value("shared") if self.share else value("directory")
        return spent(gets=gets, refreshes=refreshes, puts=value("directory"), pushes=value("useful_pushes") if self.share else 0)

    def buckets(self, cells: DataFrame, labels: DataFrame) -> int:
        """Into how many buckets the table and each wave's rows are dealt: as many tasks as a wave or the model has work for."""
        nnz, dims = cells.agg(F.count(F.lit(1)), F.approx_count_distinct("idx")).first()
        waves = max(1, math.ceil(labels.count() / (self.workers * self.batch_size)))
        wanted = max(1, math.ceil(nnz / waves / BUCKET_CELLS), math.ceil(dims / BUCKET_ENTRIES))
        return min(wanted, int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions")))

    def deal(self, cells: DataFrame, labels: DataFrame, index_map: DataFrame | None, epoch: int, root: str, buckets: int | None = None) -> Epoch:
        """An epoch's examples in their order, written by wave (and bucket)."""
        plan = cut(schedule(labels, self.batch_size, self.workers, self.seed, epoch).join(labels, "ex_id"))
        slim = plan.select("ex_id", "batch", "worker", "wave")
        examples = plan.select("ex_id", "batch", "worker", "label", "wave")
        if self.method == "co_access":
            mapped = map_examples(cells, index_map)
            rows = key_directory(mapped, slim, buckets)
            examples = examples.join(mapped.groupBy("ex_id").agg(F.count(F.lit(1)).alias("need")), "ex_id", "left")
        else:
            rows = cells.withColumnRenamed("idx", "key").join(slim, "ex_id")
            rows = rows.withColumn("_b", bucket_of("key", buckets)).repartition("wave", "_b").drop("_b") if buckets else rows
        return Epoch.write(rows, examples, "key", f"{root}/epoch={epoch}", buckets)

    def fit(self, cells: DataFrame, labels: DataFrame | None = None, index_map: DataFrame | None = None, evaluate: bool = True) -> FittedModel:
        """Train on ``cells`` and ``labels``, or on ratings (row_id, col_id, rating) where ``task`` is 'factor'."""
        if self.task == "factor":
            return self._fit_factors(cells, evaluate)
        cells, labels = check(cells, CELLS, "cells").where("val != 0"), check(labels, LABELS, "labels")
        spark = cells.sparkSession
        if self.method == "co_access" and index_map is None:
            index_map = self.partition(cells)
        stored = self.method in ("co_access", "per_index")
        root = scratch_path(spark, "run") if self.store_root is None else f"{self.store_root}/{uuid.uuid4().hex}"
        model, rows, wave_number, total = empty_model(cells), [], 0, spent()
        buckets = self.buckets(cells, labels) if stored else None
        table = KeyedTable.create(to_composite_store(model, None), f"{root}/model", buckets) if stored else None
        run_wave = stored_composite_wave if self.method == "co_access" else stored_index_wave
        for epoch in range(self.epochs):
            began, counts = time.time(), spent()
            if self.method == "gd":
                model = fit_gd(cells, labels, self.task, 1, self.step(epoch), model, self.start)
            elif self.method == "averaging":
                model = fit_averaging(cells, labels, self.task, self.workers, 1, self.step(epoch), self.seed, self.start, model, epoch)
            else:
                dealt = self.deal(cells, labels, index_map, epoch, root, buckets)
                for wave in range(dealt.waves):
                    alpha = self.step(wave_number)
                    if stored:
                        if wave % RELEASE_EVERY == 0:
                            release(spark)
                        with settings(spark, **WAVE_SETTINGS, spark__sql__shuffle__partitions=buckets):
                            made = run_wave(dealt, wave, table, self.task, alpha, self.start, self.l2, self.reduce, self.share, self.refresh)
                            counts = {k: counts[k] + v for k, v in made.items()}
                            if len(table.changed) >= self.compact_every:
                                table.compact()
                    else:
                        asked, examples = dealt.wave(wave)
                        one = examples.select("ex_id", "batch", "worker", F.lit(wave).alias("wave"))
                        asked = asked.select("ex_id", F.col("key").alias("idx"), "val")
                        model = kept(in_memory_wave(asked, examples.select("ex_id", "label"), one, model, self.task, alpha, wave, self.start, self.l2, self.reduce, self.broadcast_rows), "model")
                    wave_number += 1
                if stored:
                    model = from_store(table.rows())
                    dealt.drop()
                    release(spark)
            secs = time.time() - began
            value = objective(cells, labels, model, self.task, self.start, self.l2).first()[0] if evaluate else None
            rows.append((f"{self.task}-{self.seed}", self.method, self.workers, epoch + 1, float(value) if value is not None else None, secs, counts["gets"], counts["refreshes"], counts["puts"], counts["pushes"]))
            total = counts
        if stored:
            model = cut(model)
            table.drop()
            remove(spark, root)  # nothing stays of a finished run
        return FittedModel(model, spark.createDataFrame(rows, METRICS), total, index_map)

    def _fit_factors(self, ratings: DataFrame, evaluate: bool) -> FittedModel:
        from coaccess.operators.factor import fit_stored_factors

        layout = "composite" if self.method == "co_access" else "per_index"
        left, right, metrics = fit_stored_factors(ratings, self.rank, self.step, self.workers, self.batch_size, self.epochs, self.seed, layout, self.share, self.store_root, evaluate)
        rows = [(f"factor-{self.seed}", self.method, self.workers, m["epoch"], m["loss"], m["secs"], m["gets"], m["refreshes"], m["puts"], m["pushes"]) for m in metrics]
        both = left.withColumn("side", F.lit("L")).unionByName(right.withColumn("side", F.lit("R")))
        return FittedModel(both, ratings.sparkSession.createDataFrame(rows, METRICS), {k: metrics[-1][k] for k in spent()}, None)

    def predict(self, cells: DataFrame, fitted: FittedModel) -> DataFrame:
        return dots(cells, fitted.model, self.start).withColumnRenamed("dot", "score")


def in_memory_wave(cells, labels, plan, model, task, alpha, wave, start=0.0, l2=0.0, reduce="sum", most=20_000_000) -> DataFrame:
    """The same wave with the whole model held by every task; ValueError for a model of more than ``most`` entries."""
    if not fits_broadcast(model, most):
        raise ValueError(f"model: more than {most} entries cannot be held by every task; use a stored method")
    return wave_step(cells, labels, plan, F.broadcast(model), task, alpha, wave, start, l2, reduce)


def evaluate(scores: DataFrame, labels: DataFrame) -> DataFrame:
    """Accuracy, confusion counts and root mean squared error of ``scores`` (ex_id, score)."""
    rows = labels.join(scores, "ex_id", "left").withColumn("score", F.coalesce("score", F.lit(0.0)))
    hit = (F.col("score") > 0) == (F.col("label") > 0)
    both = lambda s, y: F.sum(((F.col("score") > 0) == s).cast("int") * ((F.col("label") > 0) == y).cast("int"))
    return rows.agg(F.avg(hit.cast("double")).alias("accuracy"), both(True, True).alias("tp"), both(True, False).alias("fp"), both(False, False).alias("tn"), both(False, True).alias("fn"), F.sqrt(F.avg(F.pow(F.col("score") - F.col("label"), 2))).alias("rmse"))


def lockfree_simulation(rows: list[tuple[float, list[tuple[int, float]]]], dims: int, task: str, alpha: float, epochs: int, workers: int = 1, staleness: int = 0, seed: int = 42) -> tuple[np.ndarray, int]:
    """In-memory descent by single examples without locks: each update reads the model up to ``staleness`` updates ago.

    Returns the weights and how many store calls the same run would make with a get and a put for each non-zero.
    ``staleness=0`` is serial descent in random order. For small models; one task, repeatable.
    """
    draw, w = np.random.default_rng(seed), np.zeros(dims)
    past, calls = [w.copy()], 0
    for _ in range(epochs):
        for i in draw.permutation(len(rows)):
            y, feats = rows[i]
            lag = int(draw.integers(0, min(staleness, workers - 1, len(past) - 1) + 1)) if staleness and workers > 1 else 0
            seen = past[-1 - lag]
            idx = np.array([k for k, _ in feats], int)
            val = np.array([v for _, v in feats])
            d = float(seen[idx] @ val) if len(idx) else 0.0
            c = {"svm": -y if y * d < 1 else 0.0, "lr": -y / (1 + np.exp(min(y * d, 700))), "ls": d - y}[task]
            w = w.copy() if staleness else w
            w[idx] -= alpha * c * val
            calls += 2 * len(idx)
            if staleness:
                past = [*past[-staleness:], w]
            else:
                past = [w]
    return w, calls
