"""The fit of all supported paths from suffixes gives what mining and a fit of each stretch give."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from ecoroute.operators import mining, regimes
from ecoroute.plans import registry
from ecoroute.sources import tables as t


def _rows(df):
    return {(tuple(r["path"]), r["regime"]): r for r in df.collect()}


def _stretches(vectors, index, lengths):
    return mining.subtrips(vectors, lengths).join(index.select("path_key"), "path_key", "left_semi")


def test_same_paths_and_lines_as_mining_and_fit(spark, sf):
    vectors = registry._costs(spark, sf)
    index = mining.supported_paths(vectors, 8)
    lengths = list(range(2, index.agg(F.max("n_segments")).first()[0] + 1))
    want = _rows(regimes.fit(_stretches(vectors, index, lengths), 2, restarts=2))
    found = regimes.fit_supported(vectors, 8, 2, restarts=2)
    got = _rows(found)
    assert got.keys() == want.keys() and len(lengths) > 2
    for at, r in got.items():
        assert r["path_key"] == want[at]["path_key"] and r["n_trips"] == want[at]["n_trips"]
        for c in ("base", "slope", "objective", "p", "q"):
            assert np.allclose(r[c], want[at][c], rtol=1e-9)
    supports = {(r["path_key"], tuple(r["path"]), r["support"], r["n_segments"]) for r in regimes.supports(found).collect()}
    assert supports == {(r["path_key"], tuple(r["path"]), r["support"], r["n_segments"]) for r in index.collect()}


def test_paths_beyond_a_group_go_to_rounds_and_their_extensions_do_not(spark):
    rng = np.random.default_rng(3)
    rows = [(k, [1, 2, 3, 4][: 2 + k % 3], rng.integers(-9, 99, 4).astype(float).tolist()[: 2 + k % 3], 2000.0 + k) for k in range(90)] + [(200, [1, 2, 9, 1, 2], [1.0, 2.0, 3.0, 4.0, 5.0], 2500.0)]
    vectors = spark.createDataFrame(rows, "trip_id long, path array<int>, cost array<double>, vehicle_factor double")
    whole, dealt = (_rows(regimes.fit_supported(vectors, 10, 2, restarts=1, max_group=m)) for m in (1000, 70))
    assert whole.keys() == dealt.keys() and {p for p, _ in dealt} == {(1, 2), (1, 2, 3), (1, 2, 3, 4), (2, 3), (2, 3, 4), (3, 4)}
    assert sum(r["n_trips"] for (p, _), r in dealt.items() if p == (1, 2)) == 92
    for at, r in dealt.items():
        assert r["n_trips"] == whole[at]["n_trips"] and r["objective"] == pytest.approx(whole[at]["objective"])


def test_steps_of_a_log_are_those_that_made_it(spark, sf):
    obs = t.order_trips(spark, sf).withColumn("energy_mwh", F.when(F.col("trip_id") % 7 != 0, F.col("energy_mwh")))
    log = t.to_log(obs)
    names = ["trip_id", "vehicle_factor", "segment_id", "energy_mwh"]
    assert sorted(map(str, t.steps_of(log).select(names).collect())) == sorted(map(str, obs.select(names).collect()))
    same = t.to_vectors(obs).select("trip_id", "path", "cost", "vehicle_factor")
    assert sorted(map(str, t.whole_trips(log).collect())) == sorted(map(str, same.collect()))
