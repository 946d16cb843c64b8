"""The experiments W1-W18: ``run(spark, 'W1', sf_dir, **parameters)`` gives one DataFrame of result rows."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coaccess.functions.losses import step_size
from coaccess.operators import access, factor, measure, partition, stats, train
from coaccess.session import cut
from coaccess.sources.workloads import RATING_WORKLOADS, WORKLOADS, d_text

EXPERIMENTS: dict[str, Callable[..., DataFrame]] = {}


def experiment(*names: str):
    def keep(f):
        EXPERIMENTS.update(dict.fromkeys(names, f))
        return f

    return keep


def run(spark: SparkSession, name: str, sf_dir: str, **parameters) -> DataFrame:
    if name not in EXPERIMENTS:
        raise ValueError(f"name: one of {sorted(EXPERIMENTS)}, not {name!r}")
    return EXPERIMENTS[name](spark, sf_dir, **({"name": name} | parameters))


def stacked(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def convergence(spark, sf, workload, task, threads=(1, 8, 16), epochs=10, batch_size=64, alpha=1 / 1024, k=100, fraction=0.01, methods=("per_index", "co_access"), runs=1, store_root=None) -> DataFrame:
    """Metric rows of every method and number of workers; ``runs`` of each are numbered in ``run``, to be averaged."""
    cells, labels = (cut(x) for x in WORKLOADS[workload](spark, sf))
    index_map = partition.build_index_map(cells, k, fraction)[0]
    found = []
    for i in range(runs):
        # methods take turns in going first, so that none has the warm session to itself
        for m in methods if i % 2 == 0 else reversed(methods):
            for t in threads:
                trainer = train.CoAccessTrainer(task=task, method=m, workers=t, batch_size=batch_size, epochs=epochs, step=step_size("constant", alpha), store_root=store_root)
                found.append(trainer.fit(cells, labels, index_map).metrics.withColumn("run", F.concat("run", F.lit(f"-{i}"))))
    return stacked(found).withColumn("workload", F.lit(workload))


@experiment("W1", "W2", "W3", "W4")
def losses(spark, sf, name="W1", **o):
    """Loss by iteration and over time, both methods, several thread counts."""
    workload, task = {"W1": ("text", "svm"), "W2": ("text", "lr"), "W3": ("basket", "svm"), "W4": ("basket", "lr")}[name]
    return measure.loss_over_time(convergence(spark, sf, o.pop("workload", workload), o.pop("task", task), **o))


@experiment("W5", "W6")
def factor_losses(spark, sf, name="W6", rank=8, alpha=1 / 16, threads=(1, 8, 16), batch_size=64, epochs=5, methods=("per_index", "co_access")):
    """Factor model: loss over time and store calls of both methods on the store, several numbers of workers."""
    ratings = cut(RATING_WORKLOADS["matrix" if name == "W5" else "ratings"](spark, sf))
    runs = [train.CoAccessTrainer(task="factor", method=m, rank=rank, workers=t, batch_size=batch_size, epochs=epochs, step=step_size("constant", alpha)).fit(ratings).metrics for m in methods for t in threads]
    return stacked(runs)


@experiment("W7", "W8")
def times(spark, sf, name="W7", workload="text", threads=(1, 2, 4, 8, 16), epochs=1, **o):
    """Seconds an iteration (W7), and speedups over the one-thread baseline and over a method's own one-thread run (W8)."""
    found = measure.time_per_iteration(convergence(spark, sf, workload, "svm", threads, epochs, **o))
    return found if name == "W7" else measure.speedup(found)


@experiment("W9")
def requests(spark, sf, name="W9", workload="text", threads=(1, 2, 4, 8, 16), batch_size=16, k=100):
    """Requests against threads: the baseline stays, shared access falls."""
    cells, labels = WORKLOADS[workload](spark, sf)
    cells = cut(cells)
    index_map = partition.build_index_map(cells, k)[0]
    return access.ladder_by_threads(access.uses(cells, access.schedule(labels, batch_size, 1), index_map), tuple(threads))


@experiment("W10", "W11", "W12")
def partitioning(spark, sf, name="W10", workload="text", ks=(0, 100, 500, 1000), dims=(1000, 5000, 20000), fractions=(0.01, 0.1, 1.0), rho=10.0):
    """Reduced requests and partitioning seconds against K (W10), dimensionality (W11) and sample size (W12)."""
    cells = cut(WORKLOADS[workload](spark, sf)[0])
    if name == "W10":
        cases = [(k, 0.01, None) for k in ks]
    elif name == "W11":
        cases = [(100, 0.01, d) for d in dims]
    else:
        cases = [(100, f, None) for f in fractions]
    rows = []
    for k, fraction, d in cases:
        some = cells if d is None else cut(cells.join(stats.top_k_exact(cells, d).select("idx"), "idx", "left_semi"))
        began = time.time()
        index_map, log = partition.build_index_map(some, k, fraction, rho, least=1 if name == "W12" else 1_000)
        secs = time.time() - began
        saved = measure.reduced_requests(some, index_map).first()
        sizes = [r["count"] for r in index_map.groupBy("key").count().collect()]  # at most K rows
        rows.append((k, fraction, d or 0, secs, int(saved["nnz"]), int(saved["reduced"]), len(sizes), max(sizes, default=1), len(log)))
    return spark.createDataFrame(rows, "k int, fraction double, dims int, secs double, nnz long, reduced long, groups int, max_group int, merges int")


@experiment("W13")
def caches(spark, sf, name="W13", workload="text", workers=16, fractions=(0.008, 0.08, 0.83), shards=4, k=100):
    """Misses and simulated seconds for caches of several shares of the model."""
    cells, labels = WORKLOADS[workload](spark, sf)
    index_map, out = partition.build_index_map(cut(cells), k)[0], []
    plan = cut(access.schedule(labels, 16, workers))
    for method, how, policy in (("per_index", None, "per_index"), ("co_access", index_map, "shared")):
        rows = cut(access.uses(cells, plan, how))
        sizes = rows.select("key", "idx").distinct().groupBy("key").agg(F.count(F.lit(1)).alias("size"))
        total = rows.select("idx").distinct().count() * 12
        out.append(measure.cache_sweep(cut(access.trace(rows, sizes, policy)), [int(total * f) for f in fractions], shards).withColumn("method", F.lit(method)))
    return stacked(out)


@experiment("W14")
def memory(spark, sf, name="W14", workload="basket", workers=16, epochs=1, batch_size=512, memory_root="/dev/shm/coaccess"):
    """Seconds with the store on disk and on a memory file system against the whole model held by every task.

    ``memory_root`` is seen by one machine only: the arm needs a local master, as its original does.
    """
    disk = convergence(spark, sf, workload, "svm", (workers,), epochs, batch_size, methods=("per_index", "co_access", "in_memory"))
    arms = [measure.time_per_iteration(disk).withColumn("store", F.lit("disk"))]
    if spark.sparkContext.master.startswith("local["):
        held = convergence(spark, sf, workload, "svm", (workers,), epochs, batch_size, store_root=memory_root)
        arms.append(measure.time_per_iteration(held).withColumn("store", F.lit("memory file system")))
    found = stacked(arms)
    base = found.where("method = 'in_memory'").select(F.col("secs").alias("_m"))
    return found.crossJoin(F.broadcast(base)).select("method", "store", "threads", "secs", (F.col("secs") / F.col("_m") - 1).alias("overhead"))  # one reference row


@experiment("W15")
def ablations(spark, sf, name="W15", workload="text", workers=8, batch_size=64, epochs=2, k=100):
    """Variants without refresh, partitioning or sharing, and averaging of local models."""
    cells, labels = (cut(x) for x in WORKLOADS[workload](spark, sf))
    index_map, out = partition.build_index_map(cells, k)[0], []
    variants = {"full": {}, "no_refresh": {"refresh": False}, "no_partitioning": {"k": 0}, "no_sharing": {"share": False}, "averaging": {"method": "averaging"}, "gd": {"method": "gd"}}
    for variant, flags in variants.items():
        trainer = train.CoAccessTrainer(**{"workers": workers, "batch_size": batch_size, "epochs": epochs} | flags)
        given = partition.singleton_map(spark) if variant == "no_partitioning" else index_map
        out.append(trainer.fit(cells, labels, given).metrics.withColumn("variant", F.lit(variant)))
    return stacked(out)


@experiment("W16")
def sizes(spark, sf, name="W16", folders=(), **o):
    """One iteration on several scale factors: time should be linear in the examples."""
    return stacked([convergence(spark, f, "text", "svm", (8,), 1, **o).withColumn("sf", F.lit(f)) for f in (folders or (sf,))])


@experiment("W17")
def cards(spark, sf, name="W17"):
    return stacked([measure.dataset_card(WORKLOADS[w](spark, sf)[0], w) for w in WORKLOADS])


@experiment("W18")
def schemes(spark, sf, name="W18", workload="cat", k=100, rho=10.0):
    """Requests, cost and wasted payload of every partitioning scheme."""
    cells, labels = WORKLOADS[workload](spark, sf)
    cells = cut(cells)
    found = {"singleton": None, "greedy": partition.build_index_map(cells, k, 0.01, rho)[0], "range": partition.range_key(8), "hash": partition.hash_key(64), "single": partition.single_key()}
    return measure.scheme_costs(cells, access.schedule(labels, 16, 8), found, rho)


def ngram_sweep(spark: SparkSession, sf: str, orders=(1, 2, 3)) -> DataFrame:
    """Dimensionality by n-gram order."""
    return stacked([measure.dataset_card(d_text(spark, sf, n)[0], f"text-{n}") for n in orders])
