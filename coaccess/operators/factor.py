"""Low-rank factor model: one key for each row or column factor, trained in the same waves."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coaccess.functions.hashing import md5_int
from coaccess.operators.partition import factor_key
from coaccess.operators.store import KeyedTable, add_to_store
from coaccess.schemas import RATINGS, check
from coaccess.session import cut, remove, scratch_path


def start_factors(ids: DataFrame, side: str, rank: int, seed: int = 42) -> DataFrame:
    """``id, f``: repeatable values in [0, 1/2) on a dyadic grid, from md5 of side, id, position and seed."""
    position = F.explode(F.sequence(F.lit(0), F.lit(rank - 1)))
    each = ids.select("id").distinct().select("id", position.alias("k"))
    value = (md5_int(F.lit(side), "id", "k", F.lit(str(seed))) % 1024) / 2048.0
    return each.groupBy("id").agg(F.transform(F.sort_array(F.collect_list(F.struct("k", value.alias("v")))), lambda e: e["v"]).alias("f"))


def start_all(ratings: DataFrame, rank: int, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    rows, cols = ratings.select(F.col("row_id").alias("id")), ratings.select(F.col("col_id").alias("id"))
    return start_factors(rows, "L", rank, seed), start_factors(cols, "R", rank, seed)


def fetched(ratings: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """Ratings with both factors and the error: two composite gets a rating."""
    rows = ratings.join(left.select(F.col("id").alias("row_id"), F.col("f").alias("l")), "row_id")
    rows = rows.join(right.select(F.col("id").alias("col_id"), F.col("f").alias("r")), "col_id")
    dot = F.aggregate(F.zip_with("l", "r", lambda a, b: a * b), F.lit(0.0), lambda acc, x: acc + x)
    return rows.withColumn("e", dot - F.col("rating"))


def factor_loss(ratings: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    return fetched(ratings, left, right).agg(F.sum(0.5 * F.col("e") * F.col("e")).alias("loss"))


def summed(rows: DataFrame, key: str, other: str) -> DataFrame:
    """``id, g``: the gradient of one side, summed position by position with partial aggregation."""
    each = rows.select(F.col(key).alias("id"), "e", F.posexplode(other).alias("k", "x"))
    total = each.groupBy("id", "k").agg(F.sum(F.col("e") * F.col("x")).alias("g"))
    return total.groupBy("id").agg(F.transform(F.sort_array(F.collect_list(F.struct("k", "g"))), lambda s: s["g"]).alias("g"))


def factor_wave(ratings: DataFrame, left: DataFrame, right: DataFrame, alpha: float) -> tuple[DataFrame, DataFrame]:
    """Both sides after one wave in which all ``ratings`` read the same version."""
    rows = fetched(ratings, left, right)

    def moved(side: DataFrame, key: str, other: str) -> DataFrame:
        out = side.join(summed(rows, key, other), "id", "left")
        return out.select("id", F.when(F.col("g").isNull(), F.col("f")).otherwise(F.zip_with("f", "g", lambda w, g: w - alpha * g)).alias("f"))

    return moved(left, "row_id", "r"), moved(right, "col_id", "l")


def rating_order(ratings: DataFrame, per_wave: int, seed: int = 42, epoch: int = 0) -> DataFrame:
    """Ratings with a wave each: about ``per_wave`` ratings by hash, without a global sort."""
    n = ratings.count()
    waves = max(1, -(-n // per_wave))
    return ratings.withColumn("wave", md5_int("row_id", "col_id", F.lit(str(seed)), F.lit(str(epoch))) % waves)


def rating_waves(ratings: DataFrame, per_wave: int, batch: int, seed: int, epoch: int, path: str) -> tuple[DataFrame, int]:
    """An epoch's ratings with batch and wave, on disk by wave."""
    order = rating_order(ratings, per_wave, seed, epoch)
    order = order.withColumn("batch", md5_int("row_id", "col_id", F.lit(str(seed)), F.lit(str(epoch)), F.lit("b")) % max(1, per_wave // batch))
    order = order.select("row_id", "col_id", "rating", F.col("batch").cast("long").alias("batch"), F.col("wave").cast("long").alias("wave"))
    waves = max(1, -(-ratings.count() // per_wave))
    slices = max(1, int(ratings.sparkSession.conf.get("spark.sql.shuffle.partitions")) // waves)
    order.repartition("wave", F.pmod(F.xxhash64("row_id"), F.lit(slices))).write.partitionBy("wave").parquet(path)
    return ratings.sparkSession.read.schema(order.schema).parquet(path), waves


def to_factor_store(left: DataFrame, right: DataFrame, layout: str, rank: int) -> DataFrame:
    """``key, members``: a whole factor under one key (composite), or each of its entries under a key of its own."""
    out = None
    for side, df in (("L", left), ("R", right)):
        each = df.select(factor_key(side).alias("_k"), F.transform("f", lambda w, i: F.struct(i.cast("long").alias("idx"), w.alias("w"))).alias("members"))
        if layout == "composite":
            each = each.select(F.col("_k").alias("key"), "members")
        else:
            each = each.select("_k", F.explode("members").alias("m")).select((F.col("_k") * rank + F.col("m.idx")).alias("key"), F.array("m").alias("members"))
        out = each if out is None else out.unionByName(each)
    return out


def from_factor_store(table: KeyedTable, layout: str, rank: int) -> tuple[DataFrame, DataFrame]:
    rows = table.rows()
    if layout == "per_index":
        each = rows.select(F.floor(F.col("key") / rank).alias("key"), F.explode("members").alias("m"))
        rows = each.groupBy("key").agg(F.sort_array(F.collect_list("m")).alias("members"))
    side = lambda s: rows.where(F.pmod("key", F.lit(2)) == s).select(F.floor(F.col("key") / 2).alias("id"), F.transform("members", lambda m: m["w"]).alias("f"))
    return side(0), side(1)


def stored_factor_wave(rows: DataFrame, table: KeyedTable, alpha: float, rank: int, layout: str, share: bool) -> dict[str, int]:
    """One wave on the store; returns the calls made.

    composite: a call for each distinct factor of the wave (``share``) or two for each rating; per_index: 2 * rank calls
    for each rating, whose products are then summed by rating.
    """
    pair = F.array(F.struct(F.lit(0).alias("side"), factor_key("L", "row_id").alias("key")), F.struct(F.lit(1).alias("side"), factor_key("R", "col_id").alias("key")))
    asked = rows.select("row_id", "col_id", "batch", "rating", F.explode(pair).alias("a")).select("row_id", "col_id", "batch", "rating", "a.side", "a.key")
    cell = ["row_id", "col_id"]
    if layout == "composite":
        on = ["key"] if share else [*cell, "key"]
        requests = asked.select(*on).distinct()
        answers = cut(requests.join(table.get(asked), "key"))
        got = asked.join(answers.withColumn("f", F.transform("members", lambda m: m["w"])).drop("members"), on)
        two = got.groupBy(*cell, "batch", "rating").agg(F.max(F.when(F.col("side") == 0, F.col("f"))).alias("l"), F.max(F.when(F.col("side") == 1, F.col("f"))).alias("r"))
        dot = F.aggregate(F.zip_with("l", "r", lambda a, b: a * b), F.lit(0.0), lambda acc, x: acc + x)
        known = two.withColumn("e", dot - F.col("rating"))
        sides = F.array(F.struct(factor_key("L", "row_id").alias("key"), F.col("r").alias("x")), F.struct(factor_key("R", "col_id").alias("key"), F.col("l").alias("x")))
        each = known.select("batch", "e", F.explode(sides).alias("s")).select("batch", "e", "s.key", F.posexplode("s.x").alias("idx", "x"))
        each = each.withColumn("idx", F.col("idx").cast("long"))
    else:
        entries = asked.select("*", F.explode(F.sequence(F.lit(0), F.lit(rank - 1))).alias("idx")).withColumn("key", F.col("key") * rank + F.col("idx"))
        answers = cut(entries.join(table.rows().select("key", F.col("members")[0]["w"].alias("w")), "key"))
        two = answers.groupBy(*cell, "batch", "rating", "idx").agg(F.max(F.when(F.col("side") == 0, F.col("w"))).alias("l"), F.max(F.when(F.col("side") == 1, F.col("w"))).alias("r"))
        e = two.groupBy(*cell).agg((F.sum(F.col("l") * F.col("r")) - F.first("rating")).alias("e"))
        sides = F.array(F.struct((factor_key("L", "row_id") * rank + F.col("idx")).alias("key"), F.col("r").alias("x")), F.struct((factor_key("R", "col_id") * rank + F.col("idx")).alias("key"), F.col("l").alias("x")))
        each = two.join(e, cell).select("batch", "e", F.col("idx").cast("long").alias("idx"), F.explode(sides).alias("s")).select("batch", "e", "s.key", "idx", "s.x")
    g = cut(each.groupBy("batch", "key", "idx").agg(F.sum(F.col("e") * F.col("x")).alias("g")))
    delta = g.groupBy("key", "idx").agg((-alpha * F.sum("g")).alias("w"))
    writers = g.groupBy("key").agg(F.countDistinct("batch").alias("writers"))
    gets = answers.count()
    _, puts = table.put(add_to_store(table.get(writers), delta).join(writers, "key"))
    pushes = asked.select("batch", "key").distinct().count() - gets if layout == "composite" and share else 0
    return {"gets": gets, "refreshes": puts if layout == "composite" else 0, "puts": puts, "pushes": pushes}


def fit_stored_factors(
    ratings: DataFrame, rank: int = 8, step: Callable[[int], float] = lambda k: 1 / 16, workers: int = 8, batch_size: int = 64, epochs: int = 5, seed: int = 42,
    layout: str = "composite", share: bool = True, store_root: str | None = None, evaluate: bool = True, compact_every: int = 16,
) -> tuple[DataFrame, DataFrame, list[dict]]:
    """L, R (id, f) and a metric row an epoch, trained on a ``KeyedTable`` in waves of ``workers * batch_size`` ratings."""
    if layout not in ("composite", "per_index"):
        raise ValueError(f"layout: 'composite' or 'per_index', not {layout!r}")
    ratings = cut(check(ratings, RATINGS, "ratings"))
    root = scratch_path(ratings.sparkSession, "factors") if store_root is None else f"{store_root}/{uuid.uuid4().hex}"
    table = KeyedTable.create(to_factor_store(*start_all(ratings, rank, seed), layout, rank), f"{root}/model")
    metrics, done = [], 0
    for epoch in range(epochs):
        began, counts = time.time(), {"gets": 0, "refreshes": 0, "puts": 0, "pushes": 0}
        order, waves = rating_waves(ratings, workers * batch_size, batch_size, seed, epoch, f"{root}/epoch={epoch}")
        for wave in range(waves):
            made = stored_factor_wave(order.where(F.col("wave") == wave), table, step(done), rank, layout, share)
            counts = {k: counts[k] + v for k, v in made.items()}
            done += 1
            if len(table.changed) >= compact_every:
                table.compact()
        secs = time.time() - began
        loss = factor_loss(ratings, *from_factor_store(table, layout, rank)).first()[0] if evaluate else None
        metrics.append({"epoch": epoch + 1, "loss": loss, "secs": secs} | counts)
    left, right = (cut(x) for x in from_factor_store(table, layout, rank))
    table.drop()
    if store_root is not None:
        remove(ratings.sparkSession, root)
    return left, right, metrics


def fit_factors(ratings: DataFrame, rank: int = 8, alpha: float = 1 / 16, per_wave: int = 512, epochs: int = 5, seed: int = 42, layout: str = "composite") -> tuple[DataFrame, DataFrame, list[dict]]:
    """L, R and a metric row an epoch with constant step and no sharing; ``layout`` decides the requests (composite 2 a rating, per_index 2 * rank)."""
    return fit_stored_factors(ratings, rank, lambda k: alpha, 1, per_wave, epochs, seed, layout, False)


def factor_requests(order: DataFrame, rank: int) -> DataFrame:
    """Gets of an epoch: one for each entry, one for each factor and rating, one for each factor and wave."""
    per_wave = order.groupBy("wave").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("row_id").alias("r"), F.countDistinct("col_id").alias("c"))
    return per_wave.agg((F.sum("n") * 2 * rank).alias("per_index"), (F.sum("n") * 2).alias("composite"), F.sum(F.col("r") + F.col("c")).alias("shared"))
