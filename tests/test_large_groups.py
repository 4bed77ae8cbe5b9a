"""A path of more trips than 50,000 is fitted in one group, from its bare numbers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ecoroute.operators import lines, regimes


def test_a_path_of_60000_trips_takes_no_rounds(spark, monkeypatch):
    monkeypatch.setattr(regimes, "fit_rounds", lambda *a, **kw: (_ for _ in ()).throw(AssertionError("rounds of joins")))
    x = F.col("id")
    cost = F.array(*(((x * m) % 1009 + x % 2 * 500).cast("double") for m in (7, 11, 13)))
    one = F.array(F.lit(1), F.lit(2), F.lit(3)).alias("path")
    subs = spark.range(60_000).select(F.lit(5).cast("long").alias("path_key"), one, (60_000 - x).alias("trip_id"), cost.alias("cost"), (2000.0 + x % 50).alias("vehicle_factor"))
    got = {r["regime"]: r for r in regimes.fit(subs, 2, restarts=1).collect()}
    i = np.arange(60_000)[::-1]
    want = lines.fit(np.stack([(i * m) % 1009 + i % 2 * 500.0 for m in (7, 11, 13)], axis=1), 2)
    assert sum(r["n_trips"] for r in got.values()) == 60_000
    for s in range(2):
        assert got[s]["n_trips"] == (want.labels == s).sum() and got[s]["objective"] == want.objective
        assert got[s]["base"] == want.bases[s].tolist() and got[s]["slope"] == want.slopes[s].tolist() and got[s]["path"] == [1, 2, 3]


def test_distance_to_a_line():
    rng = np.random.default_rng(1)
    c, base, slope = rng.normal(size=(50, 4)), rng.normal(size=4), rng.normal(size=4)
    at = (c - base) @ slope / (slope @ slope)
    assert np.allclose(lines.distance(c, base, slope), np.linalg.norm(c - base - at[:, None] * slope, axis=1))
    assert np.isclose(lines.distance(c[0], base, slope), lines.distance(c, base, slope)[0])
    assert np.allclose(lines.distance(c, base, slope * 0), np.linalg.norm(c - base, axis=1))
