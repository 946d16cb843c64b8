"""What a stored wave shuffles and what a run leaves: rows lie by key in the epoch as in the store."""

from pathlib import Path

import pytest

from coaccess.operators import store, train
from coaccess.plans import core_queries as q
from coaccess.session import checkpoint_dir, settings

from .fixtures import frames, map_of


def executed(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def payloads(spark, rows):
    return spark.createDataFrame(rows, "key long, members array<struct<idx:bigint,w:double>>, writers long")


@pytest.fixture
def fixed_plans(spark):
    with settings(spark, spark__sql__adaptive__enabled="false", spark__sql__autoBroadcastJoinThreshold=-1):
        yield


@pytest.mark.parametrize("method", ["co_access", "per_index"])
def test_a_wave_finds_its_keys_without_a_shuffle_after_puts_too(spark, tmp_path, fixed_plans, method):
    cells, labels, *_ = frames(spark)
    trainer = train.CoAccessTrainer(method=method, workers=2, batch_size=2)
    epoch = trainer.deal(cells, labels, map_of(spark, [{1, 2}, {3, 6}]), 0, str(tmp_path), 3)
    table = store.KeyedTable.create(store.to_composite_store(train.empty_model(cells), None), str(tmp_path / "model"), 3)
    for w in (1.0, 2.0):
        table.put(payloads(spark, [(k, [(k, w)], 1) for k in range(1, 7)]))
    asked, examples = epoch.wave(0)
    found = asked.select("key").distinct().join(table.get(asked), "key")
    assert "Exchange" not in executed(found) and executed(found).count("Bucketed: true") == 3
    assert found.count() and {r["members"][0]["w"] for r in found.collect()} == {2.0}
    assert epoch.most == examples.count() == 4
    table.drop()
    epoch.drop()
    assert not (tmp_path / "epoch=0").exists()


def test_dealing_by_bucket_changes_no_row(spark, tmp_path):
    cells, labels, *_ = frames(spark)
    trainer, groups = train.CoAccessTrainer(workers=2, batch_size=2), map_of(spark, [{1, 2}, {3, 6}])
    plain, dealt = (trainer.deal(cells, labels, groups, 0, str(tmp_path / str(n)), n) for n in (None, 3))
    for wave in range(3):
        one, two = (sorted(map(str, e.wave(wave)[0].select("batch", "worker", "key", "postings").collect())) for e in (plain, dealt))
        assert one == two
    assert plain.sizes == dealt.sizes and plain.most == dealt.most
    dealt.drop()


def test_a_store_keeps_no_file_of_an_older_base(spark, tmp_path):
    table = store.KeyedTable.create(payloads(spark, [(1, [(1, 1.0)], 1)]), str(tmp_path), 2)
    for w in (2.0, 3.0):
        table.put(payloads(spark, [(1, [(1, w)], 1)]))
        table.compact()
    assert len(list(tmp_path.iterdir())) == 1 and table.changed == []
    assert store.from_store(table.rows()).collect()[0]["w"] == 3.0
    table.drop()


@pytest.mark.parametrize("method", ["co_access", "per_index"])
def test_a_run_leaves_no_files_and_hands_back_memory(spark, monkeypatch, method):
    cells, labels, *_ = frames(spark)
    folder, released, inside = Path(checkpoint_dir(spark).removeprefix("file:")), [], []
    files = lambda: {p.name for p in folder.iterdir() if p.name.split("-")[0] in ("run", "changes", "answers", "gradients")}
    others, tables = files(), spark.catalog.listTables()
    monkeypatch.setattr(train, "release", lambda spark: released.append(len(inside)))
    name = "stored_composite_wave" if method == "co_access" else "stored_index_wave"
    real = getattr(train, name)
    monkeypatch.setattr(train, name, lambda *a, **b: inside.append(spark.conf.get("spark.sql.adaptive.enabled")) or real(*a, **b))
    monkeypatch.setattr(train, "RELEASE_EVERY", 2)
    adaptive = spark.conf.get("spark.sql.adaptive.enabled")
    fitted = train.CoAccessTrainer(method=method, workers=2, batch_size=1, epochs=1).fit(cells, labels, map_of(spark, [{1, 2}]))
    assert released == [0, 2, 4, 6] and inside == ["false"] * 6 and spark.conf.get("spark.sql.adaptive.enabled") == adaptive
    assert fitted.model.count() == 6 and files() == others and len(spark.catalog.listTables()) == len(tables)


def test_text_cells_lie_by_example(spark, tmp_path, fixed_plans):
    spark.createDataFrame([(i, "a b b c", "en") for i in range(5)], "doc_id long, text string, lang string").write.parquet(str(tmp_path / "documents.parquet"))
    with q.text_on_disk(spark, str(tmp_path)) as (cells, labels):
        assert "Exchange" not in executed(cells.groupBy("ex_id", "idx").count()) and cells.count() == 15 and labels.count() == 5
