import pytest

from coaccess.plans import experiments

SF = "/root/testdata/sf0.001"


def test_requests_fall_with_threads_and_the_baseline_stays(spark):
    rows = sorted(experiments.run(spark, "W9", SF, threads=(1, 8), batch_size=8).collect(), key=lambda r: r["threads"])
    assert rows[0]["naive"] == rows[1]["naive"] > rows[0]["composite"] >= rows[0]["shared"] > rows[1]["shared"]


def test_skewed_data_gains_and_near_uniform_data_hardly(spark):
    gain = {w: max(r["reduced"] / r["nnz"] for r in experiments.run(spark, "W10", SF, workload=w, ks=(0, 100)).collect()) for w in ("text", "basket")}
    assert gain["text"] > gain["basket"]


def test_schemes_and_names(spark):
    rows = {r["scheme"]: r for r in experiments.run(spark, "W18", SF).collect()}
    assert rows["greedy"]["cost"] <= rows["singleton"]["cost"] and rows["singleton"]["wasted"] == 0
    assert set(experiments.EXPERIMENTS) == {f"W{i}" for i in range(1, 19)}
    with pytest.raises(ValueError, match="name"):
        experiments.run(spark, "W99", SF)


def test_memory_arms_and_factor_runs(spark, tmp_path):
    rows = {(r["method"], r["store"]): r for r in experiments.run(spark, "W14", SF, batch_size=1024, workers=2, memory_root=str(tmp_path)).collect()}
    assert len(rows) == 5 and rows["in_memory", "disk"]["overhead"] == 0 and not any(tmp_path.iterdir())  # nothing is left there
    found = {(r["method"], r["threads"]): r for r in experiments.run(spark, "W6", SF, rank=2, threads=(2,), batch_size=512, epochs=1, alpha=1 / 64).collect()}
    a, b = found["per_index", 2], found["co_access", 2]
    assert abs(a["loss"] - b["loss"]) < 1e-9 and a["gets"] > b["gets"]
