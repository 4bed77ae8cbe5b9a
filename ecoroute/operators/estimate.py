"""Energy of a vehicle along paths: on supported paths, on paths stitched from supported windows, and from history."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ecoroute.functions import vectors as v
from ecoroute.functions.paths import path_key
from ecoroute.lineage import cut
from ecoroute.operators import lines, mining

#: Requests on one path that are answered in one step.
TOGETHER = 64
RESULT = "request_id long, kind string, vf double, n_windows int, cost array<double>, total_mwh double, reason string"


def by_path(signatures: DataFrame) -> DataFrame:
    """(path_key, path, regs): the regimes of a path as one array; as many elements as regimes."""
    one = F.struct("regime", "base", "slope", F.coalesce("n_trips", F.lit(0)).alias("n_trips"), "p", "q")
    return signatures.groupBy("path_key", "path").agg(F.sort_array(F.collect_list(one)).alias("regs"))


def locate(requests: DataFrame, signatures: DataFrame, prefix_len: int = 2, digits: int | None = None, few: bool = False) -> DataFrame:
    """``requests`` (request_id, path, prefix) with regime, vf, dist and that regime's base and slope, from the costs on
    the first ``prefix_len`` segments; requests whose path has no signatures are dropped.  ``digits``: see
    ``nearest``; ``few``: the signatures are few enough to broadcast."""
    regs = by_path(signatures).select("path_key", "regs")
    rows = requests.withColumn("path_key", path_key(F.col("path"))).join(F.broadcast(regs) if few else regs, "path_key")
    near = v.nearest("regs", F.col("prefix"), prefix_len, digits)
    return rows.withColumn("_near", near).select(*requests.columns, "_near.dist", "_near.regime", F.col("_near.coef").alias("vf"), "_near.base", "_near.slope")


def on_supported(requests: DataFrame, signatures: DataFrame, prefix_len: int = 2, digits: int | None = None, few: bool = False) -> DataFrame:
    """``requests`` with regime, vf, cost (vector) and total_mwh."""
    rows = locate(requests, signatures, prefix_len, digits, few).withColumn("cost", v.on_line(F.col("base"), F.col("slope"), F.col("vf")))
    return rows.withColumn("total_mwh", v.total(F.col("base")) + F.col("vf") * v.total(F.col("slope"))).drop("base", "slope")


def on_stitched(requests: DataFrame, index: DataFrame, signatures: DataFrame) -> DataFrame:
    """The result table for ``requests`` (request_id, path, and prefix: costs on the first segments, or factor: that of a
    vehicle which has not driven here): windows are found and checked as tables, then each request's windows, in order,
    are folded in one step, as the regime on a window hangs on the one before."""
    for name, kind in (("prefix", "array<double>"), ("factor", "double")):
        if name not in requests.columns:
            requests = requests.withColumn(name, F.lit(None).cast(kind))
    paths = cut(requests.groupBy("path").agg(F.min("request_id").alias("path_id"), F.count(F.lit(1)).alias("n")))
    chain = cut(mining.windows(paths, index))
    checked = mining.chain_check(paths, chain)
    regs = by_path(signatures).select("path_key", F.col("path").alias("_known"), "regs")
    placed = chain.withColumn("path_key", path_key(F.col("window"))).join(regs, "path_key").where("window = _known")
    order = F.sort_array(F.collect_list(F.struct("start", "regs")))
    answers = checked.join(placed.groupBy("path_id").agg(order.alias("windows")), "path_id", "left")
    part = F.pmod(F.xxhash64("request_id"), F.ceil(F.col("n") / TOGETHER))
    asked = requests.join(paths.withColumnRenamed("path", "_path"), F.col("path").eqNullSafe(F.col("_path")))
    asked = asked.groupBy("path_id", part.alias("part")).agg(F.collect_list(F.struct("request_id", "prefix", "factor")).alias("asked"))
    rows = asked.join(answers, "path_id").select("asked.request_id", "asked.prefix", "asked.factor", "windows", "n_windows", "is_valid", "reason")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for at in range(0, len(batch), 200):
                parts = [_answers(r) for r in batch[at : at + 200].to_dict("records")]
                yield pd.concat(parts, ignore_index=True)

    return rows.mapInPandas(run, RESULT)


def regimes_of(rows) -> list[lines.Regime]:
    return [lines.Regime(np.array(r["base"], float), np.array(r["slope"], float), int(r["n_trips"]), r["p"], r["q"]) for r in rows]


def _answers(r: dict) -> pd.DataFrame:
    """The answers to requests on one path."""
    ids, n = r["request_id"], 0 if r["windows"] is None else len(r["windows"])
    if not r["is_valid"] or n != r["n_windows"]:
        reason = r["reason"] if not r["is_valid"] else "window without signatures"
        out = pd.DataFrame({"request_id": ids, "kind": "sparse", "vf": None, "n_windows": n, "cost": None, "total_mwh": None, "reason": reason})
        return out.astype({"vf": float, "total_mwh": float, "cost": object})
    windows = [(int(w["start"]) - 1, regimes_of(w["regs"])) for w in r["windows"]]
    first = [lines.from_factor(f, windows[0][1]) if p is None else None for p, f in zip(r["prefix"], r["factor"], strict=True)]
    for size in {len(p) for p in r["prefix"] if p is not None}:
        at = [i for i, p in enumerate(r["prefix"]) if p is not None and len(p) == size]
        for i, x in zip(at, zip(*lines.locate_many(np.array([r["prefix"][i] for i in at], float), windows[0][1]), strict=True), strict=True):
            first[i] = x
    vf = np.array([x for _, x in first], float)
    cost = lines.fold_many(windows, np.array([s for s, _ in first]), vf)
    kind = "stitched" if n > 1 else "supported"
    return pd.DataFrame({"request_id": ids, "kind": kind, "vf": vf, "n_windows": n, "cost": list(cost), "total_mwh": cost.sum(1), "reason": "ok"})


def path_energy(requests: DataFrame, index: DataFrame, signatures: DataFrame) -> DataFrame:
    """One answer for every request: a supported path is a chain of one window, a stitched one of several, and the rest
    are named sparse with a reason."""
    return on_stitched(requests, index, signatures)


def locate_from_history(vectors: DataFrame, located: DataFrame) -> DataFrame:
    """(trip_id, vehicle_id, n_before, mean_vf_before, regime_before): what a vehicle's earlier trips say before a trip.

    ``located``: (trip_id, regime, coef), any number of rows for each trip."""
    trips = located.groupBy("trip_id").agg(F.avg("coef").alias("vf"), F.mode("regime", True).alias("regime"))
    rows = vectors.select("trip_id", "vehicle_id", "started_at").join(trips, "trip_id", "left")
    before = Window.partitionBy("vehicle_id").orderBy("started_at", "trip_id").rowsBetween(Window.unboundedPreceding, -1)
    return rows.select(
        "trip_id",
        "vehicle_id",
        F.count("vf").over(before).alias("n_before"),
        F.avg("vf").over(before).alias("mean_vf_before"),
        F.last("regime", ignorenulls=True).over(before).alias("regime_before"),
    )


def typical(labelled: DataFrame) -> DataFrame:
    """(path_key, regime, n_trips, median_vf): the largest regime of each path and its middle coefficient."""
    each = labelled.groupBy("path_key", "regime").agg(F.count(F.lit(1)).alias("n_trips"), F.percentile("coef", 0.5).alias("median_vf"))
    best = each.groupBy("path_key").agg(F.max_by(F.struct("regime", "n_trips", "median_vf"), F.struct("n_trips", -F.col("regime"))).alias("x"))
    return best.select("path_key", "x.regime", "x.n_trips", "x.median_vf")


def from_factor(labelled: DataFrame) -> DataFrame:
    """(path_key, regime, p, q): coefficient = p + q * vehicle factor, fitted per regime."""
    return labelled.groupBy("path_key", "regime").agg(
        F.regr_intercept("coef", "vehicle_factor").alias("p"), F.regr_slope("coef", "vehicle_factor").alias("q"), F.count(F.lit(1)).alias("n_trips")
    )
