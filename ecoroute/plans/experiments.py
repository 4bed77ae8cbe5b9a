"""The experiment workloads on the derived trips.

Energies there are generated from the model's own physics, so these runs test the implementation; they are no evidence
for any published figure.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ecoroute.functions import vectors as v
from ecoroute.functions.paths import endpoints, path_key
from ecoroute.lineage import cut, store
from ecoroute.operators import baselines, estimate, lines, metrics, mining, regimes, routing, search


def choose_paths(supports: DataFrame, beta: int, n_paths: int | None, seed: int = 7, most: int | None = None) -> DataFrame:
    """Up to ``n_paths`` paths of each length with at least ``beta`` trips, in seeded hash order; with ``most``, those of
    at most so many trips, the best supported first.  None: all of them."""
    rows = supports.where(F.col("support") >= beta)
    rows = rows.where(F.col("support") <= most) if most is not None else rows
    if n_paths is None:
        return rows
    first = [] if most is None else [F.col("support").desc()]
    order = Window.partitionBy("n_segments").orderBy(*first, F.xxhash64("path_key", F.lit(seed)), "path_key")
    return rows.withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= n_paths).drop("_r")


def supported_errors(own: DataFrame, k: int = 3, how: str = "anchor", bins: int = 10, holdout: bool = False) -> DataFrame:
    """(path_key, path, trip_id, method, error, truth) for line model, mean, histogram and prefix-aware mean.

    ``own``: sub-trips of the chosen paths.  ``holdout``: fit on trips with even hash, score the others.
    """
    fit_on = own.where(F.pmod(F.xxhash64("trip_id"), F.lit(2)) == 0) if holdout else own
    test = own.where(F.pmod(F.xxhash64("trip_id"), F.lit(2)) == 1) if holdout else own
    truth = test.select("path_key", "path", "trip_id", "cost", v.total(F.col("cost")).alias("truth"))
    requests = truth.select(F.monotonically_increasing_id().alias("request_id"), "path_key", "path", "trip_id", "truth", F.col("cost").alias("prefix"))
    line = estimate.on_supported(requests.drop("path_key"), regimes.fit(fit_on, k, how)).withColumn("path_key", path_key(F.col("path")))
    line = line.select("path_key", "path", "trip_id", F.lit("line").alias("method"), metrics.abs_error(F.col("total_mwh"), F.col("truth")).alias("error"), "truth")
    mean = truth.join(baselines.mean_cost(fit_on).drop("path"), "path_key").select("path_key", "path", "trip_id", F.lit("mean").alias("method"), F.abs(F.col("mean_mwh") - F.col("truth")).alias("error"), "truth")
    hist = metrics.histogram_error(truth.withColumnRenamed("truth", "total_mwh"), baselines.histogram_cost(fit_on, bins))
    hist = truth.join(hist, ["path_key", "trip_id"]).select("path_key", "path", "trip_id", F.lit("histogram").alias("method"), "error", "truth")
    head = F.aggregate(F.slice("cost", 1, 2), F.lit(0.0), lambda s, x: s + x)
    pre = truth.join(baselines.prefix_mean(fit_on).drop("path"), "path_key")
    pre = pre.select("path_key", "path", "trip_id", F.lit("prefix_mean").alias("method"), F.abs(F.col("intercept") + F.col("gain") * head - F.col("truth")).alias("error"), "truth")
    return line.unionByName(mean).unionByName(hist).unionByName(pre)


def stitched_errors(vectors: DataFrame, chosen: DataFrame, k: int = 3, how: str = "anchor") -> DataFrame:
    """(path_key, path, trip_id, method, error, truth, beta) with every trip over a whole chosen path taken out of that
    path's index and fits.  ``chosen``: paths, each with the threshold ``beta``.

    A path's supports without its trips are counts less the counts inside those trips; only windows of a chain are fitted,
    and thresholds that give a path the same chain share them."""
    n_most = chosen.agg(F.max("n_segments")).first()[0] or 0
    if n_most < 3:
        return chosen.sparkSession.createDataFrame([], "path_key long, path array<int>, trip_id long, method string, error double, truth double, beta int")
    runs = cut(chosen.select(F.col("path_key").alias("run"), F.col("path").alias("whole")).distinct())
    n = F.size("whole")
    parts = runs.where(n >= 3).withColumn("n", F.explode(F.sequence(F.lit(2), n - 1))).withColumn("start", F.explode(F.sequence(F.lit(1), n - F.col("n") + 1)))
    parts = cut(parts.select("run", "n", "start", path_key(F.slice("whole", F.col("start"), F.col("n"))).alias("path_key")))
    held_out = mining.subtrips(vectors, sorted({r[0] for r in chosen.select("n_segments").distinct().collect()}))
    covering = store(held_out.join(F.broadcast(runs.select(F.col("run").alias("path_key"))), "path_key", "left_semi").drop("start_pos"))
    subs = mining.subtrips(vectors, list(range(2, n_most))).drop("start_pos")
    every = subs.join(F.broadcast(parts.select("path_key").distinct()), "path_key", "left_semi").groupBy("path_key").agg(F.count(F.lit(1)).alias("n_all"))
    over = covering.select(F.col("path_key").alias("run"), "trip_id").distinct().join(vectors.select("trip_id", "path"), "trip_id")
    inside = over.withColumn("n", F.explode(F.sequence(F.lit(2), F.lit(n_most - 1)))).where(F.size("path") >= F.col("n"))
    inside = inside.withColumn("at", F.explode(F.sequence(F.lit(1), F.size("path") - F.col("n") + 1)))
    inside = inside.select("run", path_key(F.slice("path", F.col("at"), F.col("n"))).alias("path_key")).join(F.broadcast(parts.select("run", "path_key").distinct()), ["run", "path_key"])
    inside = inside.groupBy("run", "path_key").agg(F.count(F.lit(1)).alias("n_inside"))
    held = parts.join(every, "path_key").join(inside, ["run", "path_key"], "left").withColumn("support", F.col("n_all") - F.coalesce("n_inside", F.lit(0)))
    held = cut(held).join(chosen.select(F.col("path_key").alias("run"), "beta"), "run").where(F.col("support") >= F.col("beta"))
    best = held.groupBy("run", "beta", "start").agg(F.max(F.struct("n", "path_key")).alias("x")).select("run", "beta", "start", "x.*")
    best = best.withColumn("end", F.col("start") + F.col("n") - 1)
    earlier = F.max("end").over(Window.partitionBy("run", "beta").orderBy("start").rowsBetween(Window.unboundedPreceding, -1))
    chain = best.withColumn("_e", F.coalesce(earlier, F.lit(0))).where("end > _e").drop("_e")
    spans = F.sort_array(F.collect_list(F.struct("start", "end", "n", "path_key"))).alias("spans")
    chains = cut(chain.groupBy("run", "beta").agg(spans).withColumn("path_id", F.xxhash64("run", "spans")))
    cases = chains.select("path_id", "run", "spans").distinct().join(runs, "run")
    chain = cut(cases.select("path_id", "run", F.explode("spans").alias("x")).select("path_id", "run", "x.*"))
    checked = mining.chain_check(cases.select("path_id", F.col("whole").alias("path")), chain).where("is_valid")
    chain = cut(chain.join(checked.select("path_id"), "path_id", "left_semi"))
    windows = subs.join(F.broadcast(chain), "path_key").join(covering.select(F.col("path_key").alias("run"), "trip_id"), ["run", "trip_id"], "left_anti")
    window_key = F.xxhash64("path_id", "start")
    signs = regimes.fit(windows.withColumn("path_key", window_key), k, how)
    regs = estimate.by_path(signs).select("path_key", "regs")
    placed = chain.withColumn("path_key", window_key).join(regs, "path_key").groupBy("path_id", "run").agg(F.sort_array(F.collect_list(F.struct("start", "regs"))).alias("windows"))
    betas = chains.groupBy("path_id").agg(F.sort_array(F.collect_set("beta")).alias("betas"))
    trips = covering.select(F.col("path_key").alias("run"), "path", "trip_id", "cost").join(placed.join(betas, "path_id"), "run")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for r in batch.to_dict("records"):
                own = [(int(w["start"]) - 1, estimate.regimes_of(w["regs"])) for w in r["windows"]]
                cost = np.array(r["cost"], float)
                whole = float(lines.union_cost(lines.fold(own, lines.locate(cost[:2], own[0][1]))).sum())
                out.append((r["run"], r["path"], r["trip_id"], "line_stitched", abs(whole - cost.sum()), cost.sum(), r["betas"]))
            yield pd.DataFrame(out, columns=["path_key", "path", "trip_id", "method", "error", "truth", "betas"])

    rows = trips.mapInPandas(run, "path_key long, path array<int>, trip_id long, method string, error double, truth double, betas array<int>")
    return rows.withColumn("beta", F.explode("betas")).drop("betas")


def accuracy_grid(vectors: DataFrame, lengths: list[int], betas: list[int], n_paths: int | None = None, k: int = 3, how: str = "anchor", seed: int = 7, holdout: bool = False) -> DataFrame:
    """Average relative error for each number of segments, support threshold and method, over all supported paths or
    ``n_paths`` of each length and threshold.  A path's errors on its own trips are the same at every threshold, so they
    are made once."""
    vectors = store(vectors.select("trip_id", "path", "cost", "vehicle_factor"))
    supports = cut(mining.support(vectors, lengths).where(F.col("support") >= min(betas)))
    chosen: DataFrame | None = None
    for beta in betas:
        rows = choose_paths(supports, beta, n_paths, seed).withColumn("beta", F.lit(beta))
        chosen = rows if chosen is None else chosen.unionByName(rows)
    chosen = cut(chosen)
    own = mining.subtrips(vectors, lengths).join(F.broadcast(chosen.select("path_key").distinct()), "path_key", "left_semi")
    own = store(own)  # the methods' common rows
    rows = supported_errors(own, k, how, holdout=holdout).join(F.broadcast(chosen.select("path_key", "beta")), "path_key")
    rows = rows.unionByName(stitched_errors(vectors, chosen, k, how)).withColumn("n_segments", F.size("path"))
    return metrics.error_summary(rows, "n_segments", "beta", "method")


def long_paths(vectors: DataFrame, n_segments: int, beta: int, n_paths: int = 10, k: int = 2) -> DataFrame:
    """Paths of ``n_segments`` with fewer than ``beta`` trips: answers of the stitched model, where mean and histogram
    have none.  (n_segments, n_requests, coverage_line, coverage_mean, avg_relative_error)."""
    vectors = cut(vectors)
    supports = mining.support(vectors, [n_segments])
    chosen = cut(choose_paths(supports, 1, n_paths, most=beta - 1))
    rows = stitched_errors(vectors, chosen.withColumn("beta", F.lit(beta)), k)
    answered = rows.groupBy("path_key").agg(F.avg(metrics.relative_error(F.col("error"), F.col("truth"))).alias("err"))
    joined = chosen.join(answered, "path_key", "left").withColumn("mean_answer", F.when(F.col("support") >= beta, 1))
    return joined.groupBy("n_segments").agg(
        F.count(F.lit(1)).alias("n_requests"), F.avg(F.col("err").isNotNull().cast("double")).alias("coverage_line"),
        F.avg(F.col("mean_answer").isNotNull().cast("double")).alias("coverage_mean"), F.avg("err").alias("avg_relative_error"),
    )


def od_pairs(vectors: DataFrame, network: DataFrame, n_pairs: int = 159, apart: int = 3, seed: int = 7) -> DataFrame:
    """(query_id, trip_id, path, origin, target, factor): two intersections on a trip, ``apart`` segments or more from each
    other; trips and places on them are drawn by hashes.  The path is the driver's choice: the stretch that the trip drove."""
    draw = lambda k: F.xxhash64("trip_id", F.lit(seed), F.lit(k))
    rows = vectors.where(F.size("path") >= apart).withColumn("start_pos", F.pmod(draw(1), F.size("path") - apart + 1) + 1)
    rows = rows.withColumn("n", apart + F.pmod(draw(2), F.size("path") - apart - F.col("start_pos") + 2))
    driven = F.slice("path", F.col("start_pos").cast("int"), F.col("n").cast("int"))
    chosen = rows.select(F.col("trip_id").alias("query_id"), "trip_id", driven.alias("path"), F.col("vehicle_factor").alias("factor"))
    ended = endpoints(chosen, network).where("src <> dst").orderBy(F.xxhash64("trip_id", F.lit(seed)), "trip_id").limit(n_pairs)
    return ended.select("query_id", "trip_id", "path", F.col("src").alias("origin"), F.col("dst").alias("target"), "factor")


def route_energies(vectors: DataFrame, network: DataFrame, beta: int, max_len: int | None = None, n_pairs: int = 159, k: int = 3, obs: DataFrame | None = None, bound: str = "logged", max_segments: int | None = None, speeds: DataFrame | None = None) -> DataFrame:
    """(query_id, method, path, modelled_mwh, status) of the driver's, the fastest and the least-energy path of each OD pair,
    all scored by the same model; null where a path cannot be stitched.  ``speeds`` (segment_id, speed): the fastest path is
    that of a router which knows the traffic.  ``vectors`` are read several times: give them stored."""
    signatures = cut(regimes.fit_supported(vectors, beta, k, max_len=max_len))
    index = cut(regimes.supports(signatures))
    pairs = cut(od_pairs(vectors, network, n_pairs))
    give = None if obs is None else search.bounds_table(obs, bound, signatures)
    best, _ = search.least_energy(pairs.select("query_id", "origin", "target", "factor"), index, signatures, network, give, max_segments)
    quick = routing.fastest(network, pairs.select("origin").distinct(), speeds).select("origin", F.col("node").alias("target"), "path")
    routes = pairs.select("query_id", F.lit("driver").alias("method"), "path", "factor")
    routes = routes.unionByName(pairs.drop("path").join(quick, ["origin", "target"]).select("query_id", F.lit("fastest").alias("method"), "path", "factor"))
    routes = routes.withColumn("request_id", F.xxhash64("query_id", "method"))
    scored = estimate.on_stitched(routes.select("request_id", "path", "factor"), index, signatures).select("request_id", F.col("total_mwh").alias("modelled_mwh"), "kind")
    known = routes.join(scored, "request_id", "left").select("query_id", "method", "path", "modelled_mwh", F.col("kind").alias("status"))
    return known.unionByName(best.select("query_id", F.lit("least_energy").alias("method"), "path", F.col("cost").alias("modelled_mwh"), "status"))


def savings(energies: DataFrame) -> DataFrame:
    """(other, n_pairs, saving_of_sums, mean_saving, share_cheaper) of the least-energy paths against the two others."""
    wide = energies.groupBy("query_id").pivot("method", ["driver", "fastest", "least_energy"]).agg(F.first("modelled_mwh"))
    parts = [metrics.saving(wide.dropna(subset=[o, "least_energy"]), "least_energy", o).withColumn("other", F.lit(o)) for o in ("driver", "fastest")]
    return parts[0].unionByName(parts[1])


def case_study(energies: DataFrame, network: DataFrame, query_id: int) -> DataFrame:
    """Length, time and energy of the routes of one OD pair."""
    one = energies.where(F.col("query_id") == query_id)
    measured = metrics.route_measures(one.withColumn("route", F.col("method")), network, "route")
    return one.join(measured, F.col("method") == F.col("route")).select("method", "length_m", "duration_s", "modelled_mwh")


def tour(network: DataFrame, means: DataFrame, stops: list[int]) -> DataFrame:
    """(criterion, length_m, energy_mwh) of a tour in the given order of stops, legs by length or by mean energy."""
    priced = network.join(means.select("segment_id", "mean_mwh"), "segment_id", "left").fillna({"mean_mwh": 0.0})
    spark = network.sparkSession
    legs = spark.createDataFrame(list(enumerate(zip(stops, stops[1:], strict=False))), "leg int, ends struct<origin:int,target:int>").select("leg", "ends.*")
    out = None
    for criterion, weight in (("shortest", "length_m"), ("least_energy", "mean_mwh")):
        best = routing.relax(priced, weight, legs.select("origin").distinct())
        paths = legs.join(best.select("origin", F.col("node").alias("target"), "path"), ["origin", "target"])
        rows = paths.select(F.explode("path").alias("segment_id")).join(priced, "segment_id")
        one = rows.agg(F.sum("length_m").alias("length_m"), F.sum("mean_mwh").alias("energy_mwh")).withColumn("criterion", F.lit(criterion))
        out = one if out is None else out.unionByName(one)
    return out
