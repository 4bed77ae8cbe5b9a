from __future__ import annotations

from ecoroute.plans import experiments


def test_the_methods_share_rows_that_are_made_once(spark, monkeypatch):
    seen, real = [], experiments.supported_errors
    monkeypatch.setattr(experiments, "supported_errors", lambda own, *a, **kw: seen.append(own) or real(own, *a, **kw))
    rows = [(t, [1, 2, 3, 4], [float(t % 5), 2.0 + t % 3, 3.0, 4.0 + t], 1000.0 + t, 0) for t in range(30)]
    vectors = spark.createDataFrame(rows, "trip_id long, path array<int>, cost array<double>, vehicle_factor double, regime_true int")
    experiments.accuracy_grid(vectors, [3], [5], n_paths=2, k=2)
    plan = seen[0]._jdf.queryExecution().optimizedPlan().toString()
    assert seen[0].count() == 60 and "Generate" not in plan  # not exploded anew for each method
