import numpy as np
import pytest

from coaccess.functions.losses import step_size
from coaccess.operators import access, factor, measure, partition, store, train, uda
from coaccess.plans.planner import plan_access
from tests.fixtures import EXAMPLES, MODEL, frames, map_of

GROUPS = [[1, 5], [2, 3]]


def weights(df):
    return {r["idx"]: r["w"] for r in df.collect()}


def close(a, b):
    return a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-9 for k in a)


def test_request_ladder(spark):
    cells, _, _, plan = frames(spark)
    by_index = access.request_ladder(access.uses(cells, plan)).first()
    by_key = access.request_ladder(access.uses(cells, plan, map_of(spark, GROUPS))).first()
    pages = access.request_ladder(access.uses(cells, plan, map_of(spark, [[1, 2], [3, 4], [5, 6]]))).first()
    assert (by_index["naive"], by_index["composite"], by_index["directory"], by_index["shared"]) == (36, 36, 16, 6)
    assert (by_key["composite"], by_key["directory"], by_key["shared"]) == (25, 11, 4) and pages["composite"] == 30
    assert access.request_ladder(access.uses(cells, plan, map_of(spark, [[1, 5], [2, 3], [4, 6]]))).first()["composite"] == 24
    assert measure.reduced_requests(cells, map_of(spark, GROUPS)).first()["reduced"] == 11
    who = access.key_directory(access.map_examples(cells, map_of(spark, GROUPS)), plan).where("worker = 0 and key = 1").first()
    assert [p["ex_id"] for p in who["postings"]] == [1, 3, 4]


def test_dot_products_losses_and_gradient(spark):
    cells, labels, model, _ = frames(spark)
    dots = {r["ex_id"]: r["dot"] for r in train.dots(cells, model).collect()}
    want = [4.1, 4.2, 2.9, 2.4, 3.3, 4.8, 3.1, 2.1, 1.7, 1.7, 2.7, 0.0]
    assert np.allclose([dots[i] for i in range(1, 13)], want)
    kept = map_of(spark, GROUPS)
    mapped = access.map_examples(cells, kept)
    parts = train.partial_dots(mapped, store.to_composite_store(model, kept))
    assert abs(parts.where("ex_id = 2 and key = 2").first()["part"] - 5.2) < 1e-9
    run = {r["ex_id"]: (r["dot"], r["seen"] == r["need"]) for r in train.running_dots(parts, mapped).collect()}
    assert np.allclose([run[i][0] for i in range(1, 13)], want) and all(r[1] for r in run.values())
    assert abs(train.objective(cells, labels, model, "svm").first()[0] - 21.2) < 1e-9
    assert abs(train.objective(cells, labels, model, "lr").first()[0] - 16.669482) < 1e-6
    g = {r["idx"]: r["g"] for r in train.gradient(cells, labels, model, "svm").collect()}
    assert g == {1: 3, 2: 3, 3: 6, 4: 2, 5: 2, 6: 5}


@pytest.mark.parametrize("task", ["lr", "ls"])
def test_gradient_is_the_difference_quotient(spark, task):
    cells, labels, model, _ = frames(spark)
    g = {r["idx"]: r["g"] for r in train.gradient(cells, labels, model, task).collect()}
    at = lambda w: train.objective(cells, labels, spark.createDataFrame(list(w.items()), "idx long, w double"), task).first()[0]
    for i in (1, 6):
        up, down = {**MODEL, i: MODEL[i] + 1e-5}, {**MODEL, i: MODEL[i] - 1e-5}
        assert abs((at(up) - at(down)) / 2e-5 - g[i]) < 1e-4


def test_waves_of_the_worked_example(spark):
    cells, labels, model, plan = frames(spark)
    together = train.wave_step(cells, labels, plan, model, "svm", 1 / 8, 0)
    assert close(weights(together), {1: 1.525, 2: 0.825, 3: 0.25, 4: 0.25, 5: 0.45, 6: -1.125})
    assert abs(train.objective(cells, labels, together, "svm").first()[0] - 11.375) < 1e-9
    serial = model
    one_by_one = plan.selectExpr("ex_id", "rn", "batch", "worker", "batch as wave")
    for wave in range(3):
        serial = train.cut(train.wave_step(cells, labels, one_by_one, serial, "svm", 1 / 8, wave))
    assert close(weights(serial), {1: 1.525, 2: 0.95, 3: 0.375, 4: 0.25, 5: 0.45, 6: -1.0})
    stale = train.stale_wave_step(cells, labels, plan, model, "svm", 1 / 8, 0, map_of(spark, GROUPS))
    assert close(weights(stale), {1: 1.65, 2: 1.075, 3: 0.875, 4: 0.375, 5: 0.45, 6: -0.75})
    assert close(weights(train.in_memory_wave(cells, labels, plan, model, "svm", 1 / 8, 0)), weights(together))


def test_disjoint_partitions_train_like_serial(spark):
    cells, labels, _, plan = frames(spark)
    apart = cells.join(plan.select("ex_id", "worker"), "ex_id").selectExpr("ex_id", "idx + 100 * worker as idx", "val")
    assert all(r["shared_keys"] == 0 for r in access.disjoint_waves(access.uses(apart, plan)).collect())
    together = train.wave_step(apart, labels, plan, train.empty_model(apart), "lr", 1 / 8, 0)
    serial = train.empty_model(apart)
    for wave in range(3):
        serial = train.cut(train.wave_step(apart, labels, plan.selectExpr("ex_id", "batch", "batch as wave"), serial, "lr", 1 / 8, wave))
    assert close(weights(together), weights(serial))


def test_methods_agree_and_count_differently(spark):
    cells, labels, *_ = frames(spark)
    make = lambda method, **o: train.CoAccessTrainer(task="svm", method=method, workers=3, batch_size=4, epochs=3, step=step_size("constant", 1 / 8), k=6, sample_fraction=1.0, rho=2.0, **o).fit(cells, labels)
    runs = {m: make(m) for m in ("per_index", "co_access", "in_memory")}
    losses = {m: [r["loss"] for r in f.metrics.orderBy("epoch").collect()] for m, f in runs.items()}
    assert losses["per_index"] == losses["co_access"] == losses["in_memory"]
    assert runs["co_access"].requests["gets"] < runs["per_index"].requests["gets"] == 36 and runs["in_memory"].requests["gets"] == 0
    whole = train.CoAccessTrainer(method="per_index", workers=12, batch_size=1, epochs=2, step=step_size("constant", 1 / 64)).fit(cells, labels)
    assert close(weights(whole.model), weights(train.fit_gd(cells, labels, "svm", 2, 1 / 64)))
    scores = train.CoAccessTrainer().predict(cells, whole)
    assert 0 <= train.evaluate(scores, labels).first()["accuracy"] <= 1
    for name, bad in (("task", "x"), ("method", "x"), ("workers", 0), ("epochs", 0)):
        with pytest.raises(ValueError, match=name):
            train.CoAccessTrainer(**{name: bad})
    with pytest.raises(ValueError, match="cells"):
        train.CoAccessTrainer().fit(labels, labels)


def test_co_access_trains_on_the_composite_store(spark, monkeypatch):
    cells, labels, model, plan = frames(spark)
    kept = map_of(spark, GROUPS)
    directory = access.key_directory(access.map_examples(cells, kept), plan)
    held = store.to_composite_store(model, kept)
    want = {o: weights(train.wave_step(cells, labels, plan, model, "lr", 1 / 8, 0, 0.5, *o)) for o in ((0.0, "sum"), (0.25, "mean"))}
    for (l2, reduce), expected in want.items():
        for share in (True, False):
            got = train.co_access_wave(directory, labels, plan, held, "lr", 1 / 8, 0, 0.5, l2, reduce, share)
            assert close(weights(store.from_store(got)), expected) and got.count() == held.count()
    reads, real = [], store.multi_get
    monkeypatch.setattr(train, "multi_get", lambda s, keys: reads.append(keys.select("key").distinct().count()) or real(s, keys))
    fitted = train.CoAccessTrainer(method="co_access", workers=2, batch_size=2, epochs=1).fit(cells, labels, kept)
    assert len(reads) == 3 and sum(reads) == fitted.requests["gets"]


@pytest.mark.parametrize("flags", [{"share": False, "step": step_size("inverse", 1 / 8)}, {"reduce": "mean", "l2": 0.25}, {"refresh": False, "step": step_size("geometric", 1 / 8)}])
def test_stored_methods_equal_waves_on_frames_and_count_what_they_fetch(spark, flags):
    cells, labels, *_ = frames(spark)
    kept = map_of(spark, GROUPS)
    options = {"task": "lr", "workers": 2, "batch_size": 2, "epochs": 1, "step": step_size("constant", 1 / 8), "compact_every": 2} | flags
    plan = access.schedule(labels, 2, 2)
    for method in ("co_access", "per_index"):
        given = kept if method == "co_access" else None
        trainer = train.CoAccessTrainer(method=method, **options)
        model = train.empty_model(cells)
        for wave in range(3):
            alpha = trainer.step(wave)
            if trainer.refresh:
                model = train.cut(train.wave_step(cells, labels, plan, model, "lr", alpha, wave, 0.0, trainer.l2, trainer.reduce))
            else:
                model = train.cut(train.stale_wave_step(cells, labels, plan, model, "lr", alpha, wave, given))
        fitted = trainer.fit(cells, labels, given)
        got, want = weights(fitted.model), weights(model)
        assert all(abs(got.get(i, 0) - want.get(i, 0)) < 1e-9 for i in got.keys() | want.keys())
        ladder = access.request_ladder(access.uses(cells, plan, given)).first()
        assert fitted.requests["gets"] == ladder["naive" if method == "per_index" else "shared" if trainer.share else "directory"]
        if trainer.refresh:  # every example of a logistic task changes all that it reads
            assert fitted.requests["puts"] == ladder["directory"] and fitted.requests["refreshes"] == (ladder["refreshes"] if method == "co_access" else 0)


def test_a_wave_reads_its_own_folder_and_the_asked_keys(spark, tmp_path):
    """Rows that a wave reads do not grow with the number of examples, and the store's base is not shuffled."""
    from pyspark.sql import functions as F

    cells, labels, *_ = frames(spark)
    copies = lambda df, n: df.crossJoin(spark.range(n)).withColumn("ex_id", F.col("ex_id") + 1000 * F.col("id")).drop("id")
    for n in (1, 8):
        trainer = train.CoAccessTrainer(workers=2, batch_size=2)
        dealt = trainer.deal(copies(cells, n), copies(labels, n), map_of(spark, GROUPS), 0, str(tmp_path / str(n)))
        asked, examples = dealt.wave(1)
        assert dealt.waves == 3 * n and examples.count() == 4
        scan = asked._jdf.queryExecution().executedPlan().toString()
        assert "PartitionFilters: [isnotnull(wave" in scan
    table = store.KeyedTable.create(store.to_composite_store(cells.selectExpr("idx", "1.0D as w").distinct(), None), str(tmp_path / "model"), 4)
    keys = spark.createDataFrame([(1,), (1,), (99,)], "key long")
    assert [r["key"] for r in table.get(keys).collect()] == [1]
    kept, puts = table.put(spark.createDataFrame([(1, [(1, 5.0)], 3)], "key long, members array<struct<idx:bigint,w:double>>, writers long"))
    assert (kept, puts) == (1, 3) and weights(store.from_store(table.get(keys))) == {1: 5.0}
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        plan = table.get(keys)._jdf.queryExecution().optimizedPlan().toString()
        assert plan.index("max_by") < plan.index("Join LeftSemi")  # the join stands below the choice of the newest payload
        spark.conf.set("spark.sql.shuffle.partitions", "4")
        base = store.multi_get(spark.table(table.table), keys)._jdf.queryExecution().executedPlan().toString()
        left = base[: base.index("FileScan")]
        assert "Exchange" not in left and "Bucketed: true" in base
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    table.compact()
    assert table.changed == [] and weights(store.from_store(table.rows()))[1] == 5.0
    table.drop()


def test_in_memory_refuses_large_models(spark):
    cells, labels, *_ = frames(spark)
    with pytest.raises(ValueError, match="model"):
        train.CoAccessTrainer(method="in_memory", workers=3, batch_size=2, epochs=1, broadcast_rows=3).fit(cells, labels)


def by_hand(plan, task, alpha, key_of=None):
    """Waves over the worked example with dictionaries; with ``key_of`` the last worker of a key wins."""
    model, data = {}, {e: (f, y) for e, _, f, y in EXAMPLES}
    for wave in sorted({r["wave"] for r in plan}):
        deltas = {}
        for r in (r for r in plan if r["wave"] == wave):
            feats, y = data[r["ex_id"]]
            d = sum(v * model.get(i, 0.0) for i, v in feats.items())
            c = (-y if y * d < 1 else 0.0) if task == "svm" else -y / (1 + np.exp(y * d))
            for i, v in feats.items():
                if c:
                    deltas.setdefault(r["worker"], {}).setdefault(i, 0.0)
                    deltas[r["worker"]][i] -= alpha * c * v
        last = {}
        for w in sorted(deltas):
            last.update({key_of(i): w for i in deltas[w]} if key_of else {})
        for w, d in deltas.items():
            for i, x in d.items():
                if not key_of or last[key_of(i)] == w:
                    model[i] = model.get(i, 0.0) + x
    return model


def test_epoch_queries_use_every_example(spark):
    from coaccess.plans import core_queries as q

    cells, labels, *_ = frames(spark)
    plan = access.schedule(labels, 1, 2).collect()
    assert len({r["wave"] for r in plan}) == 6
    near = lambda a, b: a.keys() == b.keys() and all(abs(a[k] - b[k]) < 2e-6 for k in a)
    for task in ("svm", "lr"):
        assert near(weights(q.one_epoch(cells, labels, 1, 2, task)), by_hand(plan, task, q.ALPHA))
    assert near(weights(q.one_epoch(cells, labels, 1, 2, "svm", train.in_memory_wave)), by_hand(plan, "svm", q.ALPHA))
    pages = {1: 1, 5: 1, 2: 2, 3: 2}
    stale = q.one_epoch(cells, labels, 1, 2, "svm", lambda *wave: train.stale_wave_step(*wave, map_of(spark, GROUPS)))
    assert near(weights(stale), by_hand(plan, "svm", q.ALPHA, lambda i: pages.get(i, i)))
    assert {"wave_svm_epoch", "wave_lr_epoch", "wave_svm_epoch_in_memory", "stale_overwrite_epoch"} <= q.QUERIES.keys()


def test_components_of_the_whole_lineitem_graph(spark, tmp_path):
    from coaccess.plans import core_queries as q

    rows = [(1, 10, "N", 0.0), (1, 11, "R", 0.1), (2, 11, "A", 0.05), (3, 12, "N", 0.0), (4, 13, "R", 0.1)]
    spark.createDataFrame(rows, "l_orderkey long, l_partkey long, l_returnflag string, l_discount double").write.parquet(f"{tmp_path}/lineitem.parquet")
    sizes = [r["n"] for r in q.components_lineitem(spark, str(tmp_path)).groupBy("component").agg({"id": "count"}).toDF("component", "n").collect()]
    assert sorted(sizes) == [2, 2, 4]


def test_averaging_trains_in_every_epoch(spark):
    cells, labels, *_ = frames(spark)
    run = lambda epochs: train.CoAccessTrainer(task="lr", method="averaging", workers=3, epochs=epochs, step=step_size("constant", 1 / 8)).fit(cells, labels)
    one, three = run(1), run(3)
    assert not close(weights(one.model), weights(three.model))
    assert close(weights(three.model), weights(train.fit_averaging(cells, labels, "lr", 3, 3, 1 / 8)))
    losses = [r["loss"] for r in three.metrics.orderBy("epoch").collect()]
    assert losses == sorted(losses, reverse=True) and len(set(losses)) == 3


def test_lockfree_simulation_without_staleness_is_serial():
    rows = [(float(y), [(i - 1, float(v)) for i, v in f.items()]) for _, _, f, y in EXAMPLES]
    a, calls = train.lockfree_simulation(rows, 6, "svm", 1 / 8, 2, workers=4, staleness=0)
    b, _ = train.lockfree_simulation(rows, 6, "svm", 1 / 8, 2)
    assert (a == b).all() and calls == 2 * 36 * 2


def test_store_versions(spark, tmp_path):
    _, _, model, _ = frames(spark)
    kept = map_of(spark, GROUPS)
    assert close(weights(store.from_store(store.to_composite_store(model, kept))), MODEL)
    assert store.multi_get(store.to_composite_store(model, kept), spark.createDataFrame([(1,), (1,), (4,)], "key long")).count() == 2
    assert store.model_bytes(store.to_singleton_store(model)).first()["bytes"] == 72
    table = store.ModelTable.create(model, str(tmp_path / "m"))
    delta = spark.createDataFrame([(1, 0.5), (9, 1.0)], "idx long, w double")
    assert table.put_delta(delta, 1) == 1 and table.put_delta(delta, 1) == 1  # replayed: nothing changes
    table.put_delta(delta)
    assert close(weights(table.read()), {**MODEL, 1: 2.9, 9: 2.0})
    assert close(weights(store.ModelTable.open(spark, str(tmp_path / "m"), 1).read()), {**MODEL, 1: 2.4, 9: 1.0})
    table.compact()
    assert close(weights(store.ModelTable.open(spark, str(tmp_path / "m")).read()), {**MODEL, 1: 2.9, 9: 2.0})


def test_cache_simulator_against_reuse_distance(spark):
    trace = spark.createDataFrame([(i, 0, ord(c), 12) for i, c in enumerate("abcabda")], "step long, worker int, key long, bytes long")
    found = [access.simulate_cache(trace, n * 12).first()["misses"] for n in (1, 2, 3)]
    assert found == [7, 7, 4] == [access.reuse_distance_misses(trace, n).first()["misses"] for n in (1, 2, 3)]


def test_factor_model(spark):
    ratings = spark.createDataFrame([(r, c, float((r + 1) * (c + 1)) / 8) for r in range(3) for c in range(4)], "row_id long, col_id long, rating double")
    *_, metrics = factor.fit_factors(ratings, 2, 1 / 4, 12, 5)
    losses = [m["loss"] for m in metrics]
    assert losses == sorted(losses, reverse=True) and losses[-1] < losses[0] and metrics[0]["gets"] == 24
    assert factor.fit_factors(ratings, 2, 1 / 4, 12, 1, layout="per_index")[2][0]["gets"] == 48


def test_stored_factor_layouts_agree_and_sharing_falls_with_workers(spark):
    ratings = spark.createDataFrame([(r, c, float((r + 1) * (c + 1)) / 8) for r in range(3) for c in range(4)], "row_id long, col_id long, rating double")
    run = lambda **o: train.CoAccessTrainer(task="factor", rank=2, epochs=2, batch_size=2, step=step_size("constant", 1 / 8), **o).fit(ratings)
    composite, entries = run(method="co_access", workers=2), run(method="per_index", workers=2)
    flat = lambda f: {(r["side"], r["id"]): r["f"] for r in f.model.collect()}
    a, b = flat(composite), flat(entries)
    assert a.keys() == b.keys() and all(np.allclose(a[k], b[k]) for k in a) and len(a) == 7
    assert entries.requests["gets"] == 48 and run(method="co_access", workers=2, share=False).requests["gets"] == 24
    assert run(method="co_access", workers=6).requests["gets"] <= composite.requests["gets"] < 24
    left, right = factor.start_all(ratings, 2)
    for epoch in range(2):
        order = factor.rating_order(ratings, 4, 42, epoch)
        for wave in range(3):
            left, right = (train.cut(x) for x in factor.factor_wave(order.where(f"wave = {wave}"), left, right, 1 / 8))
    want = {("L", r["id"]): r["f"] for r in left.collect()} | {("R", r["id"]): r["f"] for r in right.collect()}
    assert all(np.allclose(a[k], want[k]) for k in a)
    assert partition.factor_groups(left, "R", 2).groupBy("key").count().where("count != 2").count() == 0
    with pytest.raises(ValueError, match="method"):
        train.CoAccessTrainer(task="factor", method="gd")


def test_many_threads_are_counted_in_one_pass(spark):
    cells, labels, *_ = frames(spark)
    plan = access.schedule(labels, 2, 1)
    got = {r["threads"]: r.asDict() for r in access.ladder_by_threads(access.uses(cells, plan, map_of(spark, GROUPS)), (1, 2, 4)).collect()}
    for t, row in got.items():
        want = access.request_ladder(access.uses(cells, access.schedule(labels, 2, t), map_of(spark, GROUPS))).first().asDict()
        assert {k: row[k] for k in want} == want


def test_cache_shards_are_replayed_apart(spark):
    trace = spark.createDataFrame([(i, 0, k, 12) for i, k in enumerate([0, 1, 2, 0, 3, 1, 0, 2])], "step long, worker int, key long, bytes long")
    both = access.simulate_cache(trace, 2 * 12, shards=2).first()  # one entry a shard: 0 2 0 0 2 and 1 3 1
    assert (both["hits"], both["misses"]) == (1, 7)


def test_aggregates_and_table_functions(spark):
    cells, labels, *_ = frames(spark)
    from coaccess.sources.formats import to_rows

    rows = to_rows(cells, labels)
    model = {r["idx"]: r["w"] for r in uda.sgd_aggregate(7, "svm", 1 / 8).run(rows.repartition(3)).collect()}
    assert len(model) == 7 and any(model.values())
    uda.register(spark)
    got = spark.sql("SELECT gram FROM word_grams('The cat sat', 2) ORDER BY pos").collect()
    assert [r[0] for r in got] == ["the cat", "cat sat"]
    assert spark.sql("SELECT logloss(0D, 1D), access_cost(2D, 10D)").first()[1] == 12


def test_planner_is_explained(spark):
    cells, _, _, plan = frames(spark)
    choice = plan_access(cells, plan, map_of(spark, GROUPS), 4, 72)
    assert choice.layout in choice.bytes and choice.layout in choice.explain()


def test_a_put_without_payloads_counts_nothing(spark, tmp_path):
    """A wave whose margins all hold changes no key, whether that is known before the run or found out by it."""
    table = store.KeyedTable.create(store.to_composite_store(spark.createDataFrame([(1, 1.0)], "idx long, w double"), None), str(tmp_path / "model"), 2)
    none = spark.createDataFrame([], "key long, members array<struct<idx:bigint,w:double>>, writers long")
    assert table.put(none) == (0, 0)
    keys = spark.range(8).selectExpr("id as key", "id % 2 as writers").where("writers > 5").groupBy("key").agg({"writers": "sum"}).toDF("key", "writers")
    assert table.put(store.from_store(table.rows()).selectExpr("idx as key", "array(struct(idx, w)) as members").join(keys, "key")) == (0, 0)
    assert weights(store.from_store(table.rows())) == {1: 1.0}
    table.drop()
