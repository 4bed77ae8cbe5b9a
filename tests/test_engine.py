"""The engine's tables against hand answers, brute force and each other, on the smallest derived trips."""

from __future__ import annotations

import collections

import numpy as np
import pytest
from pyspark.sql import functions as F

from ecoroute.functions import paths as pf
from ecoroute.functions import physics
from ecoroute.functions import vectors as v
from ecoroute.lineage import cut
from ecoroute.operators import baselines, estimate, lines, metrics, mining, regimes, routing, search
from ecoroute.sources import tables as t

BETA = 5


@pytest.fixture(scope="module")
def obs(spark, sf):
    return cut(t.order_trips(spark, sf))


@pytest.fixture(scope="module")
def vectors(obs):
    return cut(t.to_vectors(obs))


@pytest.fixture(scope="module")
def net(spark, sf):
    return t.nation_network(spark, sf)


@pytest.fixture(scope="module")
def model(vectors):
    index = cut(mining.supported_paths(vectors, BETA, 3))
    subs = mining.subtrips(vectors, [2, 3]).join(index.select("path_key"), "path_key", "left_semi")
    return index, cut(regimes.fit(subs, 2, restarts=1))


def trips_of(vectors):
    return [(r["trip_id"], tuple(r["path"]), r["cost"]) for r in vectors.collect()]


def test_path_algebra(spark):
    one = spark.createDataFrame([([5, 4, 6], [4, 5, 9], [5, 4], [4, 7, 10])], "a array<int>, b array<int>, p array<int>, q array<int>")
    a, b, p, q = (F.col(c) for c in "abpq")
    got = one.select(pf.union_paths(a, b), pf.is_subpath(p, a), pf.is_subpath(p, b), pf.is_subpath(p, b, False), pf.is_subpath(F.array(F.lit(7), F.lit(10)), q)).first()
    assert list(got) == [[5, 4, 6, 9], True, False, True, True]


def test_work_is_base_plus_factor_times_slope(obs):
    eff = F.lit(0.80) + F.lit(0.05) * F.col("regime_true")
    args = (F.col("speed"), F.col("accel"), F.col("duration_s"))
    area = 3 + F.col("regime_true")
    whole = physics.work(F.col("vehicle_factor") * eff, area, eff, *args)
    split = physics.base_part(area, F.col("speed"), F.col("duration_s"), eff) + F.col("vehicle_factor") * physics.slope_part(*args)
    assert obs.agg(F.max(F.abs(whole - split) / (F.abs(whole) + 1))).first()[0] < 1e-9


def test_trips_do_not_repeat_segments(vectors):
    assert vectors.where(F.size(F.array_distinct("path")) < F.size("path")).isEmpty()


def test_supports_levels_and_windows(vectors):
    trips = trips_of(vectors)
    count = collections.Counter(p[i : i + n] for _, p, _ in trips for n in range(2, 6) for i in range(len(p) - n + 1))
    got = {tuple(r["path"]): r["support"] for r in mining.supported_paths(vectors, BETA, 5).collect()}
    assert got == {p: n for p, n in count.items() if n >= BETA}
    chosen = vectors.where(F.size("path") >= 3).select(F.col("trip_id").alias("path_id"), "path")
    index = mining.supported_paths(vectors, BETA, 5)
    found = collections.defaultdict(list)
    for r in mining.windows(chosen, index).collect():
        found[r["path_id"]].append((r["start"] - 1, r["end"]))
    own = search.Index({p: [] for p in got}, {})
    valid = {r["path_id"]: r["is_valid"] for r in mining.chain_check(chosen, mining.windows(chosen, index)).collect()}
    for trip, p, _ in trips:
        if len(p) >= 3:
            chain = own.chain(p)
            assert (chain is not None) == valid[trip]
            if chain:
                assert sorted(found[trip]) == chain


def test_from_cover_drops_contained(spark):
    spans = spark.createDataFrame([(1, 1, 3), (1, 1, 2), (1, 2, 3), (1, 2, 5), (1, 4, 5)], "path_id long, start int, end int")
    assert sorted((r["start"], r["end"]) for r in mining.from_cover(spans).collect()) == [(1, 3), (2, 5)]


def test_vector_functions_in_sql_and_python(spark):
    v.register(spark)
    row = spark.sql("select line_distance(array(4.5D, 4D), array(6D, 2D), array(1D, -1D)) d, line_coef(array(4.5D, 4D), array(4D, 3D), array(1D, 2D)) c, carry_vf(array(3D, 5D), array(2D, 1D), 4D, array(1D, 4D), array(1D, 0.5D)) vf, line_coef(array(1D), array(0D), array(0D)) z").first()
    assert row["d"] == pytest.approx(0.35355, abs=1e-5) and row["c"] == pytest.approx(0.5) and row["vf"] == pytest.approx(10) and row["z"] == 0


def test_assign_and_update_agree_with_kernel(vectors):
    subs = mining.subtrips(vectors, [3])
    subs = cut(subs.join(mining.support(vectors, [3]).where("support >= 20").select("path_key"), "path_key", "left_semi"))
    first = regimes.first_pairs(subs, 2)
    rows = regimes.assign(subs, first).collect()
    lines_of = collections.defaultdict(dict)
    for r in first.collect():
        lines_of[r["path_key"]][r["regime"]] = (np.array(r["base"]), np.array(r["slope"]))
    for r in rows[:400]:
        own = lines_of[r["path_key"]]
        d = {k: float(lines.distance(np.array(r["cost"]), *bs)) for k, bs in own.items()}
        assert r["dist"] == pytest.approx(min(d.values()), abs=1e-3)
    labelled = regimes.assign(subs, first)
    for r in regimes.update(labelled).where("n_trips >= 3").limit(20).collect():
        costs = np.array([x["cost"] for x in sorted(rows, key=lambda x: x["trip_id"]) if x["path_key"] == r["path_key"] and x["regime"] == r["regime"]])
        assert r["base"] == pytest.approx(costs.mean(0).tolist()) and r["slope"] == pytest.approx(lines.slope_of(costs, "anchor").tolist(), rel=1e-6)


def test_large_groups_go_to_rounds(vectors):
    subs = mining.subtrips(vectors, [2]).where("path_key % 7 = 0")
    a = regimes.fit(subs, 2, max_group=1, rounds=2)
    assert a.select("path_key").distinct().count() == subs.select("path_key").distinct().count()
    assert {f.name for f in a.schema} == {c.split()[0] for c in regimes.SIGNATURE.split(", ")}


def test_line_model_beats_mean_where_energies_follow_lines(vectors):
    from ecoroute.plans import experiments

    rows = {(r["n_segments"], r["method"]): r["error_of_sums"] for r in experiments.accuracy_grid(vectors, [3, 4], [10], n_paths=6).collect()}
    assert rows[3, "line"] < rows[3, "mean"] and rows[3, "mean"] <= rows[3, "histogram"] * 1.05


def test_routing(spark, net):
    origins = spark.createDataFrame([(0,), (7,)], "origin int")
    best = {(r["origin"], r["node"]): r["cost"] for r in routing.relax(net, "length_m", origins, 30).collect()}
    for target in (1, 5, 12, 24):
        assert routing.label_setting(net, "length_m", 0, target)[0] == pytest.approx(best[0, target])
    low = net.withColumn("w", F.col("length_m") - 500)
    with pytest.raises(routing.NegativeWeight):
        routing.label_setting(low, "w", 0, 5)
    loop = spark.createDataFrame([(0, 0, 1, 1.0), (1, 1, 0, -2.0)], "segment_id int, src int, dst int, w double")
    with pytest.raises(ValueError, match="negative cycle"):
        routing.relax(loop, "w", spark.createDataFrame([(0,)], "origin int"))
    assert routing.label_setting(loop.where("segment_id = 0"), "w", 1, 0) is None


def test_table_search_agrees_with_heap(spark, vectors, obs, net, model):
    index, signs = model
    memory = search.index_in_memory(signs, net)
    pairs = [(1, 0, 4, 3000.0), (2, 3, 8, 4000.0), (3, 10, 13, 3500.0), (4, 5, 5, 3000.0), (5, 7, 8, 3000.0), (6, 2, 4, 3300.0), (7, 0, 20, 3000.0)]
    queries = spark.createDataFrame(pairs, "query_id long, origin int, target int, factor double")
    best, counters = search.least_energy(queries, index, signs, net, None, 5)
    got = {r["query_id"]: r for r in best.collect()}
    assert set(got) == {q for q, *_ in pairs}
    for q, o, d, f in pairs:
        longer = [(memory.energy(p, f), p) for p in search.enumerate_paths(memory, o, d, 5) if len(p) > 1 and memory.chain(p)]
        want = search.Heap(memory, None, 5).run(o, d, f)
        if want is None:
            assert got[q]["path"] is None and got[q]["cost"] is None and got[q]["status"] in ("none", "unfinished") and not longer
        else:
            assert got[q]["cost"] == pytest.approx(want[0]) and (not longer or got[q]["cost"] <= min(longer)[0] + 1e-9)
            assert (o == d) == (got[q]["path"] == []) and tuple(got[q]["path"]) == want[1]
    assert got[4]["status"] == "found" and got[1]["status"] == "unfinished"  # without a bound only a loop of nothing ends
    assert counters[0]["segments"] == 2
    # with the bound the search ends by itself, and agrees with the order of cheapest first
    give = search.bounds_table(obs, "logged") / 4
    ended, _ = search.least_energy(queries.where("query_id in (3, 5, 6)"), index, signs, net, give, None)
    for r in ended.collect():
        _, o, d, f = pairs[r["query_id"] - 1]
        want = search.Heap(memory, give, 50).run(o, d, f)
        assert r["status"] == "found" and r["cost"] == pytest.approx(want[0])
    assert search.bounds_table(obs, "logged") <= 0 and search.bounds_table(obs, "none") is None


def test_estimates_on_stitched_paths(vectors, model):
    index, signs = model
    memory = collections.defaultdict(list)
    for r in signs.orderBy("path", "regime").collect():
        memory[tuple(r["path"])].append(lines.Regime(np.array(r["base"]), np.array(r["slope"]), r["n_trips"], r["p"], r["q"]))
    own = search.Index(dict(memory), {})
    requests = vectors.where(F.size("path") == 4).limit(60).select(F.col("trip_id").alias("request_id"), "path", F.slice("cost", 1, 2).alias("prefix"))
    held = {r["request_id"]: r for r in requests.collect()}
    for r in estimate.path_energy(requests, index, signs).collect():
        q = held[r["request_id"]]
        chain = own.chain(tuple(q["path"]))
        if chain is None:
            assert r["kind"] == "sparse" and r["total_mwh"] is None and r["reason"] != "ok"
            continue
        windows = [(s, memory[tuple(q["path"][s:e])]) for s, e in chain]
        placed = lines.fold(windows, lines.locate(np.array(q["prefix"]), windows[0][1]))
        assert r["total_mwh"] == pytest.approx(float(lines.union_cost(placed).sum())) and r["n_windows"] == len(chain)


def test_weight_example_and_measures(spark):
    got = baselines.weight_example(spark.createDataFrame(baselines.WEIGHT_EXAMPLE, "trip int, cost double, weight int")).first()
    assert (got["mean"], got["by_filter"], got["by_fit"]) == (pytest.approx(4.26667, abs=1e-4), pytest.approx(3.0), pytest.approx(2.97931, abs=1e-4))
    rows = spark.createDataFrame([(1.0, 2.0), (3.0, 0.0), (1.0, -4.0)], "error double, truth double")
    s = metrics.error_summary(rows.withColumn("k", F.lit(1)), "k").first()
    assert (s["n_zero"], s["avg_relative_error"]) == (1, pytest.approx(0.375))
    pairs = spark.createDataFrame([(1.0, 2.0), (3.0, 4.0), (5.0, 5.0)], "a double, b double")
    s = metrics.saving(pairs, "a", "b").first()
    assert (s["saving_of_sums"], s["share_cheaper"]) == (pytest.approx(1 - 9 / 11), pytest.approx(2 / 3))


def test_null_energy_and_empty_tables(spark, obs, sf):
    broken = obs.withColumn("energy_mwh", F.when(F.col("pos") == 1, None).otherwise(F.col("energy_mwh")))
    assert t.to_vectors(broken).isEmpty()
    none = t.to_vectors(obs.where("false"))
    assert mining.support(none, [2]).isEmpty() and mining.rebate_bound(obs.where("false")).first()["bound_mwh"] == 0


def test_plans(spark, sf, vectors):
    plan = mining.support(vectors, [3])._jdf.queryExecution().toString()
    assert "Python" not in plan and "partial_count" in plan
    from ecoroute.plans import relational

    scan = relational.run("rel_scan_pushdown")(spark, sf)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull" in scan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double,l_shipdate" in scan


def test_map_links(spark, sf):
    from ecoroute.sources import map_links

    map_links.register(spark)
    rows = spark.read.format("map_links").load(f"{sf}/pages.parquet")
    assert rows.columns == ["page_id", "src", "dst"] and rows.count() > 0


def test_udx(spark):
    from ecoroute.functions import udx

    udx.register(spark)
    rows = spark.createDataFrame([([4.5, 4.0], [6.0, 2.0], [1.0, -1.0]), ([1.0, 1.0], [0.0, 0.0], [0.0, 0.0])], "c array<double>, e array<double>, m array<double>")
    assert [r[0] for r in rows.select(udx.line_distance_vec("c", "e", "m")).collect()] == [pytest.approx(0.353553, abs=1e-5), pytest.approx(2**0.5)]
    got = spark.sql("select * from maximal_windows(array(3, 3, 0, 5))").collect()
    assert [tuple(r) for r in got] == [(1, 3), (4, 5)]
    assert spark.sql("select * from subtrips(array(4, 7, 10), array(1D, 2D, 3D), 2)").count() == 2
    three = spark.createDataFrame([([3.0, 1.0, 4.0],), ([4.0, 3.0, 5.0],), ([5.0, 5.0, 6.0],)], "c array<double>")
    s = np.array(three.agg(udx.slope_pca("c")).first()[0])
    assert np.linalg.norm(np.cross(s, [1, 2, 1])) < 1e-6


@pytest.mark.parametrize("kind", ["parquet", "orc", "json", "csv"])
def test_formats_round_trip(spark, obs, tmp_path, kind):
    from ecoroute.schemas import TRIP
    from ecoroute.sources import formats

    some = obs.where("pos <= 2 and trip_id % 5 = 0")
    formats.save(some, str(tmp_path / kind), kind)
    back = formats.load(spark, str(tmp_path / kind), kind, TRIP)
    assert back.count() == some.count() and back.exceptAll(some.select(*back.columns)).isEmpty()


def test_trip_store_needs_no_shuffle(spark, obs):
    from ecoroute.sources import map_links

    map_links.write_trips(obs.select("trip_id", "pos", "energy_mwh"), "trip_store_test", 4)
    plan = spark.table("trip_store_test").groupBy("trip_id").agg(F.sum("energy_mwh"))._jdf.queryExecution().toString()
    assert "Exchange" not in plan
    spark.sql("drop table trip_store_test")


def test_table_steps_follow_the_kernel(spark):
    """Equal pairs at the start are passed over; a regime whose differences cancel out, or whose scale is 0, keeps a finite
    direction: what the kernel does."""
    def table(costs):
        rows = [(1, [1, 2, 3], i, [float(x) for x in c], 0) for i, c in enumerate(costs)]
        return spark.createDataFrame(rows, "path_key long, path array<int>, trip_id long, cost array<double>, regime int")

    same = [[1.0, 1, 1], [1.0, 1, 1], [2.0, 3, 4], [1.0, 0, 0], [5.0, 5, 5], [2.0, 2, 1]]
    got = regimes.first_pairs(table(same), 2).orderBy("regime").collect()
    bases, slopes = lines.first_lines(np.array(same), 2, np.arange(6))
    assert [r["base"] for r in got] == bases.tolist() and [r["slope"] for r in got] == slopes.tolist()
    for costs in ([[4.0, 3, 5], [3.0, 1, 4], [5.0, 5, 6]], [[1.0, 2, 3], [1.0, 4, 5], [1.0, 3, 9]], [[2.0, 2, 2]] * 3, [[3.0, 1, 4], [4.0, 3, 5], [5.0, 5, 6]]):
        r = regimes.update(table(costs)).first()
        assert r["base"] == pytest.approx(np.mean(costs, 0).tolist())
        assert r["slope"] == pytest.approx(lines.slope_of(np.array(costs), "anchor").tolist())


def test_od_pairs_lie_on_their_trips(vectors, net):
    from ecoroute.plans import experiments

    pairs = experiments.od_pairs(vectors, net, 40)
    rows = pairs.join(vectors.select("trip_id", F.col("path").alias("whole")), "trip_id").collect()
    assert len(rows) == 40
    ends = {r["segment_id"]: (r["src"], r["dst"]) for r in net.collect()}
    for r in rows:
        own, at = r["path"], r["whole"].index(r["path"][0])
        assert len(own) >= 3 and r["whole"][at : at + len(own)] == own and r["origin"] != r["target"]
        assert (ends[own[0]][0], ends[own[-1]][1]) == (r["origin"], r["target"])
    assert any(len(r["path"]) < len(r["whole"]) for r in rows)
