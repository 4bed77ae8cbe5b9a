"""What the routing workloads read at size: trips stored once, never derived again."""

import pytest

from ecoroute.operators import mining, regimes, routing, search
from ecoroute.plans import experiments, registry
from ecoroute.sources import tables as t

TINY = "/root/testdata/sf0.001"


class Seen(Exception):
    pass


def files_seen(monkeypatch, module, name, at, run):
    """The files that the ``at``-th argument of ``module.name`` is read from when ``run`` first calls it."""

    def stop(*args):
        raise Seen(args[at].inputFiles())

    monkeypatch.setattr(module, name, stop)
    with pytest.raises(Seen) as seen:
        run()
    return seen.value.args[0]


def test_the_case_study_router_takes_stored_speeds(spark, monkeypatch):
    files = files_seen(monkeypatch, routing, "fastest", 2, lambda: registry.case_study(spark, TINY))
    assert not [f for f in files if "lineitem" in f]


def test_od_pairs_read_the_trips_once(spark):
    trips = spark.createDataFrame([(1, [0, 2, 4], [1.0, 1.0, 1.0], 3.0)], "trip_id long, path array<int>, cost array<double>, vehicle_factor double")
    plan = experiments.od_pairs(trips, t.nation_network(spark, TINY))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("LogicalRDD [trip_id") == 1


def test_the_residual_bound_takes_stored_trips(spark, monkeypatch):
    files = files_seen(monkeypatch, mining, "segment_rebates", 0, lambda: registry.least_energy_residual_bound(spark, TINY))
    assert files and not [f for f in files if "lineitem" in f]


def test_the_traced_search_takes_its_bound_from_stored_trips(spark, monkeypatch):
    files = files_seen(monkeypatch, search, "bounds_table", 0, lambda: registry.search_trace(spark, TINY))
    assert files and not [f for f in files if "lineitem" in f]


def test_the_savings_take_their_bound_from_stored_trips(spark, monkeypatch):
    files = files_seen(monkeypatch, search, "bounds_table", 0, lambda: registry.route_savings(spark, TINY))
    assert files and not [f for f in files if "lineitem" in f]


def test_the_regime_gap_is_of_stored_trips(spark, monkeypatch):
    assert files_seen(monkeypatch, regimes, "first_pairs", 0, lambda: registry.regime_gap(spark, TINY))
