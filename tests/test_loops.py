"""What a loop over waves costs: sizes that Spark estimates, and jobs of a wave."""

from pathlib import Path

from coaccess.operators import access, store, train
from coaccess.plans import core_queries as q
from coaccess.session import checkpoint_dir, kept

from .fixtures import frames


def estimated(df) -> int:
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def test_what_is_kept_in_a_loop_has_the_size_of_its_files(spark):
    model = spark.range(10).selectExpr("id as idx", "1.0D as w")
    for _ in range(4):
        model = kept(train.apply_delta(model, model))
    assert estimated(model) < 10**6 and model.agg({"w": "sum"}).first()[0] == 160.0


def test_the_size_of_a_model_does_not_grow_with_the_waves_before(spark):
    cells, labels, _, _ = frames(spark)
    sizes = []

    def step(cells, labels, plan, model, *rest):
        sizes.append(estimated(model))
        return train.wave_step(cells, labels, plan, model, *rest)

    q.one_epoch(cells, labels, 1, 2, "svm", step).collect()
    assert len(sizes) == 6 and max(sizes) < 10**6


def test_nor_does_that_of_the_ablation(spark):
    cells, labels, _, _ = frames(spark)
    sizes = []

    def step(cells, labels, plan, model, *rest):
        sizes.append(estimated(model))
        return train.stale_wave_step(cells, labels, plan, model, *rest)

    q.one_epoch(cells, labels, 1, 2, "svm", step).collect()
    assert len(sizes) == 6 and max(sizes) < 10**6


def test_a_stored_wave_writes_its_changes_and_puts_them_and_no_more(spark, tmp_path, monkeypatch):
    cells, labels, _, plan = frames(spark)
    mapped = access.map_examples(cells, None)
    need = mapped.groupBy("ex_id").count().withColumnRenamed("count", "need")
    examples = plan.select("ex_id", "batch", "worker", "wave").join(labels, "ex_id").join(need, "ex_id")
    epoch = train.Epoch.write(access.key_directory(mapped, plan.select("ex_id", "batch", "worker", "wave")), examples, "key", str(tmp_path / "epoch"))
    table = store.KeyedTable.create(store.to_composite_store(train.empty_model(cells), None), str(tmp_path / "model"), 2)
    written = []
    monkeypatch.setattr(train, "kept", lambda df, name: written.append(name) or kept(df, name))
    monkeypatch.setattr(train, "cut", lambda df: written.append("cut") or kept(df, "cut"))
    made = train.stored_composite_wave(epoch, 0, table, "svm", 1 / 8)
    assert written == ["changes"] and made["gets"] == 6 and made["puts"] == made["refreshes"] == 16
    want = train.wave_step(cells, labels, plan, train.empty_model(cells), "svm", 1 / 8, 0)
    assert {r["idx"]: r["w"] for r in store.from_store(table.rows()).collect()} == {r["idx"]: r["w"] for r in want.collect()}


def test_an_epoch_hands_back_what_its_waves_leave(spark, monkeypatch):
    cells, labels, _, _ = frames(spark)
    folder, given_back, standing = checkpoint_dir(spark).removeprefix("file:"), [], []
    models = lambda: {p.name for p in Path(folder).glob("model-*")}
    others = models()

    def step(*wave):
        standing.append(len(models() - others))
        return train.stale_wave_step(*wave)

    monkeypatch.setattr(q, "RELEASE_EVERY", 2)
    monkeypatch.setattr(q, "release", lambda spark: given_back.append(len(standing)))
    q.one_epoch(cells, labels, 1, 2, "svm", step).collect()
    assert given_back == [0, 2, 4] and standing == [1] * 6 and len(models() - others) == 1
