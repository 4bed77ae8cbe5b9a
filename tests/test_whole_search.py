"""Searches go on until no candidate is left, however many segments that takes."""

import inspect

import pytest
from pyspark.sql import functions as F

from ecoroute.functions.paths import path_key
from ecoroute.operators import regimes, search
from ecoroute.plans import experiments, registry


class Seen(Exception):
    pass


@pytest.mark.parametrize("name", ["search_trace", "route_savings", "case_study"])
def test_the_registered_searches_have_no_stop(spark, monkeypatch, name):
    def stop(*args, **named):
        raise Seen(inspect.signature(real).bind(*args, **named).arguments.get("max_segments"))

    real = search.least_energy
    monkeypatch.setattr(search, "least_energy", stop)
    monkeypatch.setattr(search, "bounds_table", lambda *a: 0.0)
    monkeypatch.setattr(regimes, "fit_supported", lambda *a, **kw: spark.createDataFrame([], regimes.SIGNATURE))
    monkeypatch.setattr(experiments, "od_pairs", lambda *a: spark.createDataFrame([], "query_id long, path array<int>, origin int, target int, factor double"))
    with pytest.raises(Seen) as seen:
        registry.queries()[name](spark, "/root/testdata/sf0.001")
    assert seen.value.args[0] is None


def test_a_path_of_fourteen_segments_is_found(spark):
    n = 14
    paths = [list(range(at, at + size)) for size in (2, 3) for at in range(n - size + 1)]
    rows = [(0, p, 1, 0, [1.0] * len(p), [0.0] * len(p), 20, 0.0, 0.0, 0.0) for p in paths]
    signs = spark.createDataFrame(rows, regimes.SIGNATURE).withColumn("path_key", path_key(F.col("path")))
    net = spark.createDataFrame([(s, s, s + 1) for s in range(n)], "segment_id int, src int, dst int")
    asked = spark.createDataFrame([(1, 0, n, 1.0)], "query_id long, origin int, target int, factor double")
    sizes, real = [], search.store
    with pytest.MonkeyPatch.context() as patch:
        patch.setattr(search, "store", lambda df: sizes.append(real(df)) or sizes[-1])
        best, counters = search.least_energy(asked, regimes.supports(signs), signs, net, 0.0)
    answer = best.first()
    assert (answer["path"], answer["cost"], answer["status"]) == (list(range(n)), pytest.approx(n), "found")
    assert [c["segments"] for c in counters] == list(range(2, n + 1))
    # Spark's estimate of a round's size is that of its files, not a product over all rounds before
    assert max(int(str(x._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) for x in sizes) < 1e7
