"""The accuracy grid leaves out no length, threshold or supported path."""

import inspect

import pytest
from pyspark.sql import functions as F

from ecoroute.plans import experiments, registry


class Seen(Exception):
    pass


def test_the_registered_grid_is_whole(spark, monkeypatch):
    def stop(*args, **named):
        raise Seen(inspect.signature(real).bind(*args, **named).arguments)

    real = experiments.accuracy_grid
    monkeypatch.setattr(experiments, "accuracy_grid", stop)
    with pytest.raises(Seen) as seen:
        registry.accuracy_grid(spark, "/root/testdata/sf0.001")
    asked = seen.value.args[0]
    assert (asked["lengths"], asked["betas"], asked.get("n_paths")) == ([3, 4, 5, 6], [5, 10, 20, 50], None)


def test_every_supported_path_is_scored(spark):
    rows = [(t, [10 * (t % 25) + i for i in range(4)], [float(t % 7), 2.0 + t % 3, 3.0, 4.0 + t]) for t in range(200)]
    vectors = spark.createDataFrame(rows, "trip_id long, path array<int>, cost array<double>").withColumn("vehicle_factor", F.col("trip_id") * 1.0)
    got = {(r["n_segments"], r["beta"], r["method"]): r["n_rows"] for r in experiments.accuracy_grid(vectors, [3, 4], [5, 8, 9], k=2).collect()}
    # 25 paths of four segments, 50 of three, eight trips each; none has nine.  Without its own trips no stretch is left
    assert got == {(n, beta, m): rows for n, rows in ((3, 400), (4, 200)) for beta in (5, 8) for m in ("line", "mean", "histogram", "prefix_mean")}
