from __future__ import annotations

from ecoroute.functions import paths as pf


def test_a_repeated_segment_may_count_as_linked(spark):
    net = spark.createDataFrame([(0, 0, 1), (1, 1, 0), (2, 5, 6)], "segment_id int, src int, dst int")
    trips = spark.createDataFrame([(1, [0, 1, 0]), (2, [0, 1]), (3, [0, 2])], "path_id long, path array<int>")
    assert dict(pf.linked(trips, net, simple=False).collect()) == {1: True, 2: True, 3: False}
    assert dict(pf.linked(trips, net).collect()) == {1: False, 2: True, 3: False}
