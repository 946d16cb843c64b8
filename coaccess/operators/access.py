"""How examples reach the store: mapping, key directory, sharing, request counts under each policy, caches."""

from __future__ import annotations

from collections import OrderedDict

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from coaccess.functions.hashing import md5_int
from coaccess.functions.losses import access_cost
from coaccess.operators.partition import keyed, range_key


def schedule(ids: DataFrame, batch_size: int, workers: int, seed: int = 42, epoch: int = 0) -> DataFrame:
    """``ex_id, rn, batch, worker, wave`` of one epoch in md5 order.

    The order is cut by hash prefix: ranks inside a prefix are local to a task, and only the prefixes' counts
    (4096 at most) are summed up in one place.
    """
    if batch_size < 1 or workers < 1:
        raise ValueError(f"batch_size and workers: 1 or more, not {batch_size} and {workers}")
    h = F.md5(F.concat_ws("|", F.col("ex_id").cast("string"), F.lit(str(seed)), F.lit(str(epoch))))
    rows = ids.select("ex_id").distinct().withColumn("_h", h).withColumn("_p", F.substring("_h", 1, 3))
    counts = rows.groupBy("_p").agg(F.count(F.lit(1)).alias("_c"))
    before = counts.select("_p", (F.sum("_c").over(Window.orderBy("_p")) - F.col("_c")).alias("_before"))
    local = rows.withColumn("_r", F.row_number().over(Window.partitionBy("_p").orderBy("_h", "ex_id")) - 1)
    rn = local.join(F.broadcast(before), "_p").select("ex_id", (F.col("_before") + F.col("_r")).alias("rn"))
    batch = F.floor(F.col("rn") / batch_size)
    return rn.select("ex_id", "rn", batch.alias("batch"), (batch % workers).cast("int").alias("worker"), F.floor(batch / workers).alias("wave"))


def map_examples(cells: DataFrame, index_map: DataFrame | None) -> DataFrame:
    """Examples under composite keys, on the fly: ``ex_id, key, entries``."""
    return keyed(cells, index_map).groupBy("ex_id", "key").agg(F.sort_array(F.collect_list(F.struct("idx", "val"))).alias("entries"))


def bucket_of(key: str, buckets: int) -> Column:
    """The bucket that Spark's bucketed tables give to a key."""
    return F.pmod(F.hash(key), F.lit(buckets))


def key_directory(mapped: DataFrame, plan: DataFrame, buckets: int | None = None) -> DataFrame:
    """Inverted index of each worker's batch: ``batch, worker, wave, key, postings``, dealt by wave and bucket of the key if these are given."""
    rows, by = mapped.join(plan, "ex_id"), ["wave", "worker", "batch", "key"]
    if buckets:
        rows, by = rows.withColumn("_b", bucket_of("key", buckets)).repartition("wave", "_b"), ["wave", "_b", *by[1:]]
    return rows.groupBy(*by).agg(F.sort_array(F.collect_list(F.struct("ex_id", "entries"))).alias("postings")).drop("_b")


def vertical_order(mapped: DataFrame, plan: DataFrame) -> DataFrame:
    """Examples visited key by key inside a worker."""
    return mapped.join(plan, "ex_id").repartition("worker").sortWithinPartitions("worker", "wave", "key", "ex_id")


def uses(cells: DataFrame, plan: DataFrame, index_map: DataFrame | None = None, key: Column | None = None) -> DataFrame:
    """One row per non-zero with its key and place in the plan."""
    rows = cells.where("val != 0")
    rows = rows.withColumn("key", key) if key is not None else keyed(rows, index_map)
    return rows.join(plan, "ex_id")


def request_ladder(rows: DataFrame) -> DataFrame:
    """Gets of one epoch under each policy, from ``uses``.

    naive: one for each non-zero; composite: one for each example and key; directory: one for each batch and key;
    shared: one for each wave and key; refreshes: keys read again before they are written.
    """
    batch_key = rows.groupBy("wave", "batch", "worker", "key").agg(F.count(F.lit(1)).alias("nnz"), F.countDistinct("ex_id").alias("ex"))
    wave_key = batch_key.groupBy("wave", "key").agg(F.sum("nnz").alias("nnz"), F.sum("ex").alias("ex"), F.count(F.lit(1)).alias("dir"), F.countDistinct("worker").alias("workers"))
    return wave_key.agg(
        F.sum("nnz").alias("naive"), F.sum("ex").alias("composite"), F.sum("dir").alias("directory"), F.count(F.lit(1)).alias("shared"),
        F.sum("dir").alias("refreshes"), F.sum(F.col("workers") - 1).alias("useful_pushes"), F.max("workers").alias("max_contention"), F.round(F.avg("workers"), 6).alias("avg_contention"),
    )


def ladder_by_threads(rows: DataFrame, threads: tuple[int, ...]) -> DataFrame:
    """``request_ladder`` for several numbers of workers at once, from ``rows`` (ex_id, batch, key).

    What a batch asks for does not depend on the workers, so the non-zeros are shuffled once; only (batch, key) rows are
    counted again for each number. Batches of one wave belong to different workers.
    """
    batch_key = rows.groupBy("batch", "key").agg(F.count(F.lit(1)).alias("nnz"), F.countDistinct("ex_id").alias("ex"))
    each = batch_key.withColumn("threads", F.explode(F.array(*[F.lit(t) for t in threads])))
    wave_key = each.groupBy("threads", F.floor(F.col("batch") / F.col("threads")).alias("wave"), "key").agg(F.sum("nnz").alias("nnz"), F.sum("ex").alias("ex"), F.count(F.lit(1)).alias("dir"))
    return wave_key.groupBy("threads").agg(
        F.sum("nnz").alias("naive"), F.sum("ex").alias("composite"), F.sum("dir").alias("directory"), F.count(F.lit(1)).alias("shared"),
        F.sum("dir").alias("refreshes"), F.sum(F.col("dir") - 1).alias("useful_pushes"), F.max("dir").alias("max_contention"), F.round(F.avg("dir"), 6).alias("avg_contention"),
    )


def wasted_pushes(rows: DataFrame, workers: int) -> DataFrame:
    """Copies of fetched keys that no other worker of the wave needed."""
    per = rows.groupBy("wave", "key").agg(F.countDistinct("worker").alias("w"))
    return per.agg(F.count(F.lit(1)).alias("fetched"), F.sum(F.lit(workers) - F.col("w")).alias("wasted"))


def push_requesters(rows: DataFrame, seed: int = 42) -> DataFrame:
    """Who fetches a key in a wave: the first worker of a repeatable race."""
    race = md5_int("wave", "worker", "key", F.lit(str(seed)))
    who = rows.select("wave", "worker", "key").distinct().withColumn("_race", race)
    first = Window.partitionBy("wave", "key").orderBy("_race", "worker")
    return who.withColumn("_r", F.row_number().over(first)).where("_r = 1").select("wave", "key", "worker")


def push_timeline(rows: DataFrame, seed: int = 42) -> DataFrame:
    """Pushes while directories are still being built: per fetch, who has already indexed the key and who will later.

    Worker w indexes the examples of its batch in order; a push at the fetching step serves entries indexed so far at
    once, the rest when their turn comes, without another fetch.
    """
    step = F.row_number().over(Window.partitionBy("wave", "worker").orderBy("rn", "key"))
    steps = rows.select("wave", "worker", "key", "rn").distinct().withColumn("step", step)
    first = steps.groupBy("wave", "key").agg(F.min("step").alias("fetched_at"))
    done = steps.join(first, ["wave", "key"])
    at_once = F.sum((F.col("step") <= F.col("fetched_at")).cast("int"))
    return done.groupBy("wave").agg(F.count(F.lit(1)).alias("entries"), at_once.alias("served_at_fetch"), F.sum((F.col("step") > F.col("fetched_at")).cast("int")).alias("served_later"))


def serial_dot_join(cells: DataFrame, page: int, group: int, reorder: bool = True, seed: int = 42) -> DataFrame:
    """Requests of the earlier serial method: examples reordered into groups that share pages, one request a page and group."""
    rows = cells.where("val != 0").withColumn("page", range_key(page))
    pages = rows.groupBy("ex_id").agg(F.array_sort(F.collect_set("page")).alias("pages"))
    order = ["pages", "ex_id"] if reorder else [F.md5(F.concat_ws("|", F.col("ex_id").cast("string"), F.lit(str(seed)))), "ex_id"]
    # dealt by first page, so that no task sorts all examples
    deal = (F.col("pages")[0] if reorder else md5_int("ex_id") % 64).alias("_d")
    ranked = pages.withColumn("_d", deal).withColumn("g", F.floor((F.row_number().over(Window.partitionBy("_d").orderBy(*order)) - 1) / group))
    asked = ranked.select("_d", "g", F.explode("pages").alias("page")).distinct()
    return asked.agg(F.count(F.lit(1)).alias("requests"), F.countDistinct("_d", "g").alias("groups"))


def disjoint_waves(rows: DataFrame) -> DataFrame:
    """Per wave, keys that more than one worker touches; 0 means that parallel equals serial."""
    per = rows.groupBy("wave", "key").agg(F.countDistinct("worker").alias("w"))
    return per.groupBy("wave").agg(F.sum((F.col("w") > 1).cast("int")).alias("shared_keys"))


def resident_state(rows: DataFrame) -> DataFrame:
    """Most model entries that a worker needs in a wave, against one running dot-product for each of its examples."""
    per = rows.groupBy("wave", "worker").agg(F.countDistinct("idx").alias("entries"), F.countDistinct("ex_id").alias("dots"))
    return per.agg(F.max("entries").alias("max_entries"), F.max("dots").alias("max_dots"))


def wasted_payload(rows: DataFrame, sizes: DataFrame) -> DataFrame:
    """Members fetched and not used by the example that asked."""
    used = rows.groupBy("ex_id", "key").agg(F.count(F.lit(1)).alias("used"))
    return used.join(sizes, "key").agg(F.sum("size").alias("fetched"), F.sum(F.col("size") - F.col("used")).alias("wasted"))


def trace(rows: DataFrame, sizes: DataFrame, policy: str = "directory", bytes_per_entry: int = 12) -> DataFrame:
    """Requests in the order in which the store sees them: ``step, worker, key, bytes``.

    per_index and composite keep the examples' order; local_batch sorts inside each worker's batch; global_batch and
    shared ask for each key once in a wave (the former behind a barrier).
    """
    if policy in ("per_index", "composite"):
        asked = rows.groupBy("wave", "rn", "worker", "key").agg(F.count(F.lit(1)).alias("_n"))
        order = ["wave", "rn", "key"]
    elif policy in ("directory", "local_batch"):
        asked = rows.select("wave", "batch", "worker", "key").distinct()
        order = ["wave", "key", "batch"] if policy == "directory" else ["wave", "batch", "key"]
    elif policy in ("global_batch", "shared"):
        asked = rows.groupBy("wave", "key").agg(F.min("worker").alias("worker"))
        order = ["wave", "key"]
    else:
        raise ValueError(f"policy: unknown {policy!r}")
    # ranks are local to a wave; the wave's number stands in the upper digits of the step
    step = F.col("wave") * F.lit(1 << 32) + F.row_number().over(Window.partitionBy("wave").orderBy(*order[1:]))
    asked = asked.join(sizes, "key")
    return asked.select(step.cast("long").alias("step"), F.col("worker").cast("int").alias("worker"), "key", (F.col("size") * bytes_per_entry).cast("long").alias("bytes"))


def simulate_cache(requests: DataFrame, capacity: int, shards: int = 1, t_seek: float = 10.0, bytes_per_entry: int = 12) -> DataFrame:
    """``hits, misses, secs`` of an LRU cache of ``capacity`` bytes, dealt over shards by key.

    Each shard is sorted by Spark and replayed as a stream: a task holds the keys in its cache, never its part of the trace.
    Shards are sub-caches of a store, so their number should grow with the trace.
    """
    import pyarrow as pa

    schema = "hits long, misses long, secs double"

    def replay(batches):
        shard, held, room, hits, misses, secs = None, OrderedDict(), 0, 0, 0, 0.0
        for batch in batches:
            for s, key, size in zip(*[batch.column(c).to_pylist() for c in ("_s", "key", "bytes")], strict=True):
                if s != shard:
                    shard, room = s, capacity // shards
                    held = OrderedDict()
                if key in held:
                    held.move_to_end(key)
                    hits += 1
                    continue
                misses += 1
                secs += access_cost(size / bytes_per_entry, t_seek)
                held[key] = size
                room -= size
                while room < 0 and held:
                    room += held.popitem(last=False)[1]
        yield pa.RecordBatch.from_pydict({"hits": [hits], "misses": [misses], "secs": [secs]})

    dealt = requests.withColumn("_s", F.pmod(F.col("key"), F.lit(shards)).cast("int")).repartition(max(1, shards), "_s").sortWithinPartitions("_s", "step")
    found = dealt.select("_s", "key", "bytes").mapInArrow(replay, schema)
    return found.agg(F.sum("hits").alias("hits"), F.sum("misses").alias("misses"), F.sum("secs").alias("secs"))


def reuse_distance_misses(requests: DataFrame, entries: int) -> DataFrame:
    """LRU misses for unit payloads by reuse distance: distinct keys since the last use (small traces)."""
    w = Window.partitionBy("key").orderBy("step")
    last = requests.select("step", "key", F.lag("step").over(w).alias("before"))
    between = last.alias("a").join(requests.alias("b"), (F.col("b.step") > F.col("a.before")) & (F.col("b.step") < F.col("a.step")), "left")
    distance = between.groupBy("a.step", "a.before").agg(F.countDistinct("b.key").alias("d"))
    missed = F.col("before").isNull() | (F.col("d") >= entries)
    return distance.agg(F.count(F.lit(1)).alias("requests"), F.sum(missed.cast("int")).alias("misses"))
