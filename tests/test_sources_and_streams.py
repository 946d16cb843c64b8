import pytest
from pyspark.sql import functions as F

from coaccess.operators.store import ModelTable
from coaccess.operators.train import empty_model, gradient
from coaccess.schemas import CELLS, check
from coaccess.session import load
from coaccess.sources import formats, workloads
from coaccess.streaming import online
from tests.fixtures import frames

SF = "/root/testdata/sf0.001"


def test_libsvm_round_trip(spark, tmp_path):
    cells, labels, *_ = frames(spark)
    formats.write_libsvm(cells, labels, str(tmp_path / "x"))
    got, lab = formats.read_libsvm(spark, str(tmp_path / "x"))
    assert got.count() == 36 and lab.count() == 12 and got.agg(F.sum("val")).first()[0] == cells.agg(F.sum("val")).first()[0]


def test_cleaning_sums_repeats_and_drops_zeros_and_nulls(spark):
    raw = spark.createDataFrame([(1, 1, 1.0), (1, 1, 2.0), (1, 2, 0.0), (1, None, 1.0), (2, 3, 1.0), (2, 3, -1.0)], "ex_id long, idx long, val double")
    assert [tuple(r) for r in formats.clean_cells(raw).collect()] == [(1, 1, 3.0)]
    with pytest.raises(ValueError, match="cells"):
        check(raw.drop("val"), CELLS, "cells")


def test_vocabulary_mode_matches_hash_mode(spark):
    docs = spark.createDataFrame([(1, "a b a c"), (2, "b b"), (3, None)], "doc_id long, text string")
    by_rank = workloads.featurise(docs, "doc_id", "text", mode="vocabulary")
    assert sorted(map(tuple, by_rank.collect())) == [(1, 1, 1.0), (1, 2, 1.0), (1, 3, 1.0), (2, 1, 1.0)]
    assert workloads.featurise(docs, "doc_id", "text").count() == by_rank.count()


def test_streams_equal_their_batch_twins(spark, tmp_path):
    stream = formats.stream_events(spark, SF)
    batch = load(spark, SF, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    got = online.collect_available(online.daily_counts(stream), "daily", "complete", str(tmp_path / "a"), spark)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, online.daily_counts(batch).collect()))
    assert online.collect_available(online.once_only(stream), "once", "append", str(tmp_path / "b"), spark).count() == batch.count()


def test_online_fit_equals_one_batch_step_and_survives_a_replay(spark, tmp_path):
    table = ModelTable.create(spark.createDataFrame([], "idx long, w double"), str(tmp_path / "m"))
    rows = workloads.d_stream(formats.stream_events(spark, SF)).drop("ts")
    for _ in range(2):  # the second run finds nothing new
        online.stream_fit(rows, table, str(tmp_path / "p"), alpha=1 / 1024).awaitTermination()
    batch = workloads.d_stream(load(spark, SF, "events")).drop("ts")
    cells, labels = formats.to_cells(batch)
    want = {r["idx"]: -r["g"] / 1024 for r in gradient(cells, labels, empty_model(cells), "svm").collect()}
    got = {r["idx"]: r["w"] for r in table.read().collect()}
    assert got.keys() == want.keys() and all(abs(got[i] - want[i]) < 1e-9 for i in want)


def test_running_slices_keep_state(spark, tmp_path):
    stream = workloads.d_stream(formats.stream_events(spark, SF)).select(F.explode("feats").alias("e")).select(F.col("e.idx").alias("key"), F.col("e.val").alias("w"))
    got = online.collect_available(online.running_slices(stream), "slices", "update", str(tmp_path / "s"), spark)
    want = workloads.d_stream(load(spark, SF, "events")).select(F.explode("feats").alias("e")).groupBy("e.idx").agg(F.sum("e.val").alias("w"))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_filters_and_columns_reach_the_scan(spark):
    from coaccess.queries import QUERIES

    plan = QUERIES["rel_scan_filter_project"](spark, SF)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_shipdate)" in plan and "l_comment" not in plan
