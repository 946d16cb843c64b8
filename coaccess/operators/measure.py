"""Measures over metric rows and request traces."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coaccess.functions.losses import access_cost
from coaccess.operators.access import push_requesters, schedule, serial_dot_join, simulate_cache, uses, wasted_payload
from coaccess.operators.partition import affinity, keyed, total_cost
from coaccess.operators.stats import index_frequency, prune, top_k_exact, top_k_sketch
from coaccess.session import cut


def loss_over_time(metrics: DataFrame) -> DataFrame:
    w = Window.partitionBy("run", "method", "threads").orderBy("epoch")
    return metrics.withColumn("at", F.sum("secs").over(w)).select("run", "method", "threads", "epoch", "loss", "at")


def time_per_iteration(metrics: DataFrame) -> DataFrame:
    return metrics.groupBy("method", "threads").agg(F.avg("secs").alias("secs"))


def speedup(times: DataFrame, reference: str = "per_index") -> DataFrame:
    """Over the reference method with one thread, and over the method's own one-thread run."""
    base = times.where((F.col("method") == reference) & (F.col("threads") == 1)).select(F.col("secs").alias("_ref"))
    own = times.where("threads = 1").select("method", F.col("secs").alias("_own"))
    out = times.crossJoin(F.broadcast(base)).join(own, "method")  # one reference row
    return out.select("method", "threads", F.round(F.col("_ref") / F.col("secs"), 6).alias("speedup"), F.round(F.col("_own") / F.col("secs"), 6).alias("self_speedup"))


def time_to_loss(metrics: DataFrame, target: float) -> DataFrame:
    """First time at or below ``target``; null where it is not reached."""
    at = loss_over_time(metrics)
    return at.groupBy("method", "threads").agg(F.min(F.when(F.col("loss") <= target, F.col("at"))).alias("secs"))


def overhead(store_secs: float, memory_secs: float) -> float:
    return store_secs / memory_secs - 1


def reduced_requests(cells: DataFrame, index_map: DataFrame | None) -> DataFrame:
    """Gets saved by partitioning alone: distinct (example, key) against non-zeros."""
    rows = keyed(cells.where("val != 0"), index_map)
    return rows.groupBy("ex_id").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("key").alias("k")).agg(F.sum("n").alias("nnz"), F.sum("k").alias("composite"), F.sum(F.col("n") - F.col("k")).alias("reduced"))


def sketch_quality(cells: DataFrame, k: int, max_items: int) -> DataFrame:
    """Recall of the sketch's top-k against the exact one, and its mean over-estimate."""
    exact = top_k_exact(cells, k).select("idx", F.col("n").alias("true_n"))
    found = top_k_sketch(cells, k, max_items).join(index_frequency(cells).withColumnRenamed("n", "all_n"), "idx")
    return found.join(exact, "idx", "left").agg((F.count("true_n") / F.lit(k)).alias("recall"), F.avg(F.col("n") - F.col("all_n")).alias("over"))


def cost_reduction(cells: DataFrame, index_map: DataFrame, rho: float) -> DataFrame:
    before = total_cost(cells, None, rho).select(F.col("cost").alias("before"))
    return before.crossJoin(total_cost(cells, index_map, rho).select(F.col("cost").alias("after"))).withColumn("saved", F.col("before") - F.col("after"))  # one row each


def dataset_card(cells: DataFrame, name: str, bytes_per_entry: int = 12) -> DataFrame:
    """Table of sizes; distinct counts by two plain aggregations, so nothing is expanded."""
    cells = cut(cells.where("val != 0").select("ex_id", "idx"))  # the text is taken apart once for both
    per_idx = cells.groupBy("idx").agg(F.count(F.lit(1)).alias("n"))
    dims = per_idx.agg(F.count(F.lit(1)).alias("dims"), F.sum("n").alias("nnz"))
    ex = cells.groupBy("ex_id").agg(F.count(F.lit(1)).alias("n")).agg(F.count(F.lit(1)).alias("examples"), F.max("n").alias("max_nnz"))
    return dims.crossJoin(ex).select(F.lit(name).alias("name"), "dims", "examples", "nnz", "max_nnz", (F.col("nnz") * (8 + 8)).alias("bytes"), (F.col("dims") * bytes_per_entry).alias("model_bytes"))  # one row each


def co_occurrence_strength(cells: DataFrame, k: int) -> DataFrame:
    """Mean over pairs of kept indices of joint count over the smaller frequency: which workload has groups to find."""
    pairs = affinity(prune(cells, top_k_exact(cells, k)))
    node = pairs.where("p_i = p_j")
    joined = pairs.where("p_i < p_j").join(node.select("p_i", F.col("n").alias("n_i")), "p_i").join(node.select("p_j", F.col("n").alias("n_j")), "p_j")
    return joined.agg(F.avg(F.col("n") / F.least("n_i", "n_j")).alias("strength"), F.count(F.lit(1)).alias("pairs"))


def cache_sweep(requests: DataFrame, capacities: list[int], shards: int = 1, t_seek: float = 10.0) -> DataFrame:
    out = None
    for c in capacities:
        one = simulate_cache(requests, c, shards, t_seek).withColumn("capacity", F.lit(c))
        out = one if out is None else out.unionByName(one)
    return out


def simulated_time(requests: DataFrame, t_seek: float = 10.0) -> DataFrame:
    """Requests' cost with a barrier after each wave: the slowest worker of a wave counts. ``step`` holds the wave in its upper digits."""
    cost = requests.withColumn("wave", F.shiftright("step", 32)).withColumn("c", t_seek + F.col("bytes") / 12)
    per = cost.groupBy("wave", "worker").agg(F.sum("c").alias("c"))
    return per.groupBy("wave").agg(F.max("c").alias("c")).agg(F.sum("c").alias("sim_secs"))


def scheme_costs(cells: DataFrame, plan: DataFrame, schemes: dict, rho: float) -> DataFrame:
    """Requests, cost and wasted payload of several partitionings: name -> index map or key column."""
    out = None
    for name, how in schemes.items():
        is_map = how is None or isinstance(how, DataFrame)
        rows = uses(cells, plan, how if is_map else None, None if is_map else how)
        sizes = rows.select("key", "idx").distinct().groupBy("key").agg(F.count(F.lit(1)).alias("size"))
        asked = rows.select("ex_id", "key").distinct().join(sizes, "key").agg(F.count(F.lit(1)).alias("gets"), F.sum(rho + F.col("size")).alias("cost"))
        one = asked.crossJoin(wasted_payload(rows, sizes)).select(F.lit(name).alias("scheme"), "gets", "cost", "wasted")  # one row each
        out = one if out is None else out.unionByName(one)
    return out


def policy_times(cells: DataFrame, labels: DataFrame, index_map: DataFrame | None, batch_size: int = 64, workers: int = 8, t_seek: float = 10.0, page: int = 8) -> DataFrame:
    """``policy, requests, work, secs`` of an epoch: how concurrent partitions may organise their access.

    per_index and composite: every partition for itself; local_batch: batched and reordered inside a partition, nothing
    shared, no barrier; pooled: the requests of all partitions put together, one after another behind a barrier; shared:
    each key fetched by one worker and pushed, the workers side by side; serial: one thread with reordered groups of
    range pages. ``work`` is the cost of all requests; side by side, the busiest worker counts, and behind a barrier the
    whole wave.
    """
    plan = cut(schedule(labels, batch_size, workers))
    out = None
    for policy, how in (("per_index", None), ("composite", index_map), ("local_batch", index_map), ("pooled", index_map), ("shared", index_map)):
        rows = uses(cells, plan, how)
        sizes = rows.select("key", "idx").distinct().groupBy("key").agg(F.count(F.lit(1)).alias("size"))
        if policy in ("per_index", "composite"):
            asked = rows.select("wave", "worker", "ex_id", "key").distinct()
        elif policy == "local_batch":
            asked = rows.select("wave", "worker", "key").distinct()
        else:
            asked = push_requesters(rows).select("wave", "worker", "key")
        cost = asked.join(sizes, "key").withColumn("c", access_cost(F.col("size"), t_seek))
        by_worker = cost.groupBy("wave", "worker").agg(F.count(F.lit(1)).alias("n"), F.sum("c").alias("c"))
        by_wave = by_worker.groupBy("wave").agg(F.sum("n").alias("n"), F.sum("c").alias("work"), F.max("c").alias("slowest"))
        one = by_wave.agg(F.sum("n").alias("requests"), F.sum("work").alias("work"), F.sum("work" if policy == "pooled" else "slowest").alias("secs"))
        one = one.withColumn("policy", F.lit(policy))
        out = one if out is None else out.unionByName(one)
    serial = serial_dot_join(cells, page, batch_size).select("requests", (F.col("requests") * access_cost(page, t_seek)).alias("work"))
    return out.unionByName(serial.select("*", F.col("work").alias("secs"), F.lit("serial").alias("policy"))).select("policy", "requests", "work", "secs")
