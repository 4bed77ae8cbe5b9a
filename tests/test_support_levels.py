from __future__ import annotations

from ecoroute.operators import mining


def test_levels_go_on_until_one_is_empty(spark):
    rows = [(k, list(range(1, 9))) for k in range(3)] + [(9, [1, 2, 11])]
    vectors = spark.createDataFrame(rows, "trip_id long, path array<int>")
    got = {tuple(r["path"]) for r in mining.supported_paths(vectors, 3).collect()}
    assert got == {tuple(range(a, b)) for a in range(1, 9) for b in range(a + 2, 10)}


def test_screen_loses_no_supported_path(spark):
    rows = [(k, [k % 5, 10 + k % 3, 20 + k % 4, 30]) for k in range(120)] + [(500, [1]), (501, [])]
    vectors = spark.createDataFrame(rows, "trip_id long, path array<int>")
    want = {(tuple(r["path"]), r["support"]) for r in mining.support(vectors, [2, 3]).where("support >= 8").collect()}
    for width in (1, 8, 1 << 16):
        got = {(tuple(r["path"]), r["support"]) for r in mining.screened_support(vectors, [2, 3], 8, width).collect()}
        assert got == want and want
    assert mining.screened_support(vectors.where("false"), [2], 1).isEmpty()
