"""The measures over metric rows read the event log."""

import pytest

from coaccess.plans import core_queries as q


@pytest.mark.parametrize("name", ["speedup", "time_to_loss"])
def test_measures_change_with_the_events(spark, tmp_path, name):
    rows = [(1, 1, "view", 9.5, '{"k": 20}'), (2, 1, "view", 3.0, '{"k": 4}'), (3, 1, "purchase", 4.2, '{"k": 2}'), (4, 2, "click", 1.0, '{"k": 5}'), (5, 2, "signup", 1.9, '{"k": 7}')]
    spark.createDataFrame(rows, "event_id long, user_id long, event_type string, value double, props string").write.parquet(str(tmp_path / "events.parquet"))
    found = {(r["method"], r["threads"]): tuple(r)[2:] for r in q.QUERIES[name](spark, str(tmp_path)).collect()}
    if name == "time_to_loss":
        assert found == {("per_index", 1): (14.0,), ("co_access", 1): (5.0,), ("per_index", 8): (2.0,), ("co_access", 8): (None,)}
    else:  # mean seconds 7, 5, 2, 2
        assert found == {("per_index", 1): (1.0, 1.0), ("co_access", 1): (1.4, 1.0), ("per_index", 8): (3.5, 3.5), ("co_access", 8): (3.5, 2.5)}
