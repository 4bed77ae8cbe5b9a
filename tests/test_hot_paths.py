"""Paths beyond ``max_group`` trips get the same fit as the others."""

from __future__ import annotations

import numpy as np
import pytest

from ecoroute.operators import regimes


def _subtrips(spark):
    rng = np.random.default_rng(3)
    rows = []
    for key in (1, 2, 3):
        for trip in range(60):
            factor = 2000.0 + 40 * int(rng.integers(20))
            which = trip % 2
            cost = [500.0 * which + factor * (1 + which) / 9, 300.0 + factor / (4 + which), 90.0 - factor * which / 50] + rng.normal(0, 3, 3)
            if key == 2 and trip < 20:
                cost = np.array([700.0, 800.0, 50.0])  # the first pairs are equal
            if key == 3:
                cost = np.array([1.0, 2.0, 3.0])  # all pairs are equal
            rows.append((key, [key, 8, 9], trip, [float(x) for x in cost], factor))
    return spark.createDataFrame(rows, "path_key long, path array<int>, trip_id long, cost array<double>, vehicle_factor double").cache()


@pytest.mark.parametrize("how", ["anchor", "extreme", "pca"])
def test_hot_paths_are_fitted_like_others(spark, how):
    subs = _subtrips(spark)
    wanted = {(r["path_key"], r["regime"]): r for r in regimes.fit(subs, 2, how).collect()}
    got = {(r["path_key"], r["regime"]): r for r in regimes.fit(subs, 2, how, max_group=5).collect()}
    assert got.keys() == wanted.keys() and {k for k, _ in got} == {1, 2, 3}
    for at, w in wanted.items():
        g = got[at]
        assert g["n_trips"] == w["n_trips"] and g["objective"] == pytest.approx(w["objective"], rel=1e-6, abs=1e-6), at
        assert g["base"] == pytest.approx(w["base"]) and g["slope"] == pytest.approx(w["slope"], rel=1e-5, abs=1e-8), at
        assert g["p"] == pytest.approx(w["p"], rel=1e-5, abs=1e-3) and g["q"] == pytest.approx(w["q"], rel=1e-5, abs=1e-6), at
