"""Distances that are equal at six decimals go to the lower regime, as in the SQL."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from ecoroute.operators import regimes
from ecoroute.plans.registry import near

SIGNS = "path_key long, path array<int>, regime int, base array<double>, slope array<double>"


def test_assign_takes_the_lower_of_equal_lines(spark):
    cost = [0.1 + 1e-8, 0.1]
    signs = spark.createDataFrame([(1, [1, 2], 0, [0.1, 0.1], [0.0, 1.0]), (1, [1, 2], 1, cost, [1.0, 0.0])], SIGNS)
    subs = spark.createDataFrame([(1, [1, 2], 7, cost, 1.0)], "path_key long, path array<int>, trip_id long, cost array<double>, vehicle_factor double")
    assert regimes.assign(subs, signs).first()["regime"] == 1
    assert regimes.assign(subs, signs, digits=6).first()["regime"] == 0


def test_estimates_take_the_lower_of_equal_lines(spark):
    from ecoroute.functions.paths import path_key
    from ecoroute.operators import estimate

    cost = [0.1 + 1e-8, 0.1]
    signs = spark.createDataFrame([(1, [1, 2, 3], 0, [0.1, 0.1, 5.0], [0.0, 1.0, 2.0]), (1, [1, 2, 3], 1, [*cost, 9.0], [1.0, 0.0, 2.0])], SIGNS)
    signs = signs.withColumn("path_key", path_key(F.col("path"))).withColumns({"n_trips": F.lit(0), "p": F.lit(0.0), "q": F.lit(0.0)})
    requests = spark.createDataFrame([(7, [1, 2, 3], [*cost, 1.0])], "request_id long, path array<int>, prefix array<double>")
    assert estimate.on_supported(requests, signs).first()["regime"] == 1
    got = estimate.on_supported(requests, signs, digits=6).first()
    assert got["regime"] == 0 and got["total_mwh"] == pytest.approx(5.2)


def test_rounding_follows_the_binary_value(spark):
    rows = spark.createDataFrame([(1.005,), (-2.5,), (0.0625,), (-0.0,)], "x double")
    assert [r[0] for r in rows.select(near("x", 0)).collect()] == [1.0, -3.0, 0.0, 0.0]
    assert [r[0] for r in rows.select(near("x", 3)).collect()] == [1.005, -2.5, 0.063, 0.0]
