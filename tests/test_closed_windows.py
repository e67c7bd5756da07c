from heavybox.operators import approx
from heavybox.queries import QUERIES

from .test_streams import EVENTS, events


def test_boxes_of_closed_windows_are_found_on_a_table(spark, tmp_path, monkeypatch):
    spark.createDataFrame(events(40), EVENTS).coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    seen, method = [], approx.shifted_grid_sample
    monkeypatch.setattr(approx, "shifted_grid_sample", lambda p, *k, **o: (seen.append(p._jdf.queryExecution().optimizedPlan().toString()), method(p, *k, **o))[1])
    QUERIES["st_closed_window_box"](spark, str(tmp_path)).collect()
    assert seen and not any("Aggregate" in plan or "StateStore" in plan for plan in seen)
