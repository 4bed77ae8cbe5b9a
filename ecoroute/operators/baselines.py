"""Estimates that do not know the vehicle: means, histograms, segment-wise costs, and a prefix-aware regression."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ecoroute.functions import vectors as v


def totals(subtrips: DataFrame) -> DataFrame:
    return subtrips.select("path_key", "path", "trip_id", v.total(F.col("cost")).alias("total_mwh"))


def mean_cost(subtrips: DataFrame) -> DataFrame:
    """(path_key, path, n_trips, mean_mwh)."""
    return totals(subtrips).groupBy("path_key", "path").agg(F.count(F.lit(1)).alias("n_trips"), F.avg("total_mwh").alias("mean_mwh"))


def histogram_cost(subtrips: DataFrame, bins: int = 10) -> DataFrame:
    """(path_key, path, bin, lo, hi, weight): equal widths between a path's least and largest total; one bin if equal."""
    t = totals(subtrips)
    ends = t.groupBy("path_key", "path").agg(F.min("total_mwh").alias("least"), F.max("total_mwh").alias("most"), F.count(F.lit(1)).alias("n"))
    width = (F.col("most") - F.col("least")) / bins
    at = F.when(width > 0, F.least(F.floor((F.col("total_mwh") - F.col("least")) / width), F.lit(bins - 1))).otherwise(0).cast("int")
    rows = t.join(ends.drop("path"), "path_key").withColumns({"bin": at, "width": width})
    lo = F.col("least") + F.col("bin") * F.col("width")
    return rows.groupBy("path_key", "path", "bin", lo.alias("lo"), (lo + F.col("width")).alias("hi")).agg((F.count(F.lit(1)) / F.max("n")).alias("weight"))


def segment_means(obs: DataFrame, by: str | None = None) -> DataFrame:
    """(segment_id[, bucket], n_trips, mean_mwh); ``by``: 'hour' or 'month' of the trip's start."""
    keys = ["segment_id"]
    if by:
        obs, keys = obs.withColumn("bucket", {"hour": F.hour, "month": F.month}[by]("started_at")), ["segment_id", "bucket"]
    return obs.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_trips"), F.avg("energy_mwh").alias("mean_mwh"))


def edge_mean(paths: DataFrame, means: DataFrame, key: str = "path_id") -> DataFrame:
    """(key, total_mwh): sum of segment means; null if a segment has none."""
    rows = paths.select(key, F.explode("path").alias("segment_id")).join(means.select("segment_id", "mean_mwh"), "segment_id", "left")
    whole = F.bool_and(F.col("mean_mwh").isNotNull())
    return rows.groupBy(key).agg(F.when(whole, F.sum("mean_mwh")).alias("total_mwh"))


def segment_speeds(obs: DataFrame, by: str = "month") -> DataFrame:
    """(segment_id, bucket, speed): harmonic mean speeds in a time bucket."""
    rows = obs.withColumn("bucket", {"hour": F.hour, "month": F.month}[by]("started_at"))
    return rows.groupBy("segment_id", "bucket").agg((F.sum("length_m") / F.sum("duration_s")).alias("speed"))


def edge_distribution(paths: DataFrame, obs: DataFrame, bin_mwh: int = 20_000, key: str = "path_id") -> DataFrame:
    """(key, bin, weight): segment histograms on one grid of ``bin_mwh``, convolved along the path as if independent."""
    cells = obs.groupBy("segment_id", F.floor(F.col("energy_mwh") / bin_mwh).cast("long").alias("b")).agg(F.count(F.lit(1)).alias("n"))
    hists = cells.groupBy("segment_id").agg(F.sort_array(F.collect_list(F.struct("b", "n"))).alias("h"))
    rows = paths.select(key, F.posexplode("path").alias("at", "segment_id")).join(hists, "segment_id")
    rows = rows.groupBy(key).agg(F.sort_array(F.collect_list(F.struct("at", "h"))).alias("hs"), F.count(F.lit(1)).alias("k"))
    whole = rows.join(paths.select(key, F.size("path").alias("m")), key).where("k = m")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for r in batch.to_dict("records"):
                low, dist = 0, np.ones(1)
                for x in r["hs"]:
                    bins = {int(c["b"]): float(c["n"]) for c in x["h"]}
                    own = np.zeros(max(bins) - min(bins) + 1)
                    for b, n in bins.items():
                        own[b - min(bins)] = n
                    low, dist = low + min(bins), np.convolve(dist, own / own.sum())
                yield pd.DataFrame({key: r[key], "bin": np.arange(low, low + len(dist)), "weight": dist})[lambda d: d.weight > 1e-12]

    return whole.mapInPandas(run, f"{key} long, bin long, weight double")


def edge_moments(paths: DataFrame, obs: DataFrame, key: str = "path_id") -> DataFrame:
    """(key, mean_mwh, variance): sums of segment means and variances."""
    m = obs.groupBy("segment_id").agg(F.avg("energy_mwh").alias("m"), F.var_pop("energy_mwh").alias("s"))
    rows = paths.select(key, F.explode("path").alias("segment_id")).join(m, "segment_id")
    return rows.groupBy(key).agg(F.sum("m").alias("mean_mwh"), F.sum("s").alias("variance"))


def chain_distribution(subtrips: DataFrame, bin_mwh: int = 50_000) -> DataFrame:
    """(path_key, path, bin, weight) for paths of n segments from their two overlapping stretches of n - 1: the joint
    buckets of the first stretch, times the last segment's bucket given the shared part's.  ``subtrips`` holds lengths
    n - 1 (both stretches) of at least 2; the n-long paths are those that the stretches can form."""
    b = lambda c: F.floor(c / bin_mwh).cast("long")
    n = F.size("path")
    head = subtrips.select("path", b(F.aggregate(F.slice("cost", 2, n - 1), F.lit(0.0), lambda s, x: s + x)).alias("shared"), b(F.col("cost")[0]).alias("first"))
    tail = subtrips.select("path", b(F.aggregate(F.slice("cost", 1, n - 1), F.lit(0.0), lambda s, x: s + x)).alias("shared"), b(F.element_at("cost", -1)).alias("last"))
    left = head.groupBy("path", "shared", "first").agg(F.count(F.lit(1)).alias("c"))
    left = left.withColumn("p", F.col("c") / F.sum("c").over(Window.partitionBy("path")))
    right = tail.groupBy("path", "shared", "last").agg(F.count(F.lit(1)).alias("d")).withColumnRenamed("path", "_q")
    right = right.withColumn("q", F.col("d") / F.sum("d").over(Window.partitionBy("_q", "shared")))
    left = left.withColumn("_inner", F.slice("path", 2, n - 1))
    right = right.withColumn("_inner", F.slice("_q", 1, F.size("_q") - 1))
    both = left.join(right, ["_inner", "shared"]).withColumn("whole", F.concat("path", F.array(F.element_at("_q", -1))))
    both = both.where(F.size(F.array_distinct("whole")) == F.size("whole"))
    out = both.groupBy(F.col("whole").alias("path"), (F.col("first") + F.col("shared") + F.col("last")).alias("bin")).agg(F.sum(F.col("p") * F.col("q")).alias("w"))
    return out.withColumn("weight", F.col("w") / F.sum("w").over(Window.partitionBy("path"))).drop("w")


def prefix_mean(subtrips: DataFrame, prefix_len: int = 2) -> DataFrame:
    """(path_key, path, intercept, gain): the whole's total regressed on the first segments' total."""
    head = F.aggregate(F.slice("cost", 1, prefix_len), F.lit(0.0), lambda s, x: s + x)
    rows = subtrips.select("path_key", "path", v.total(F.col("cost")).alias("y"), head.alias("x"))
    return rows.groupBy("path_key", "path").agg(
        F.coalesce(F.regr_intercept("y", "x"), F.avg("y")).alias("intercept"), F.coalesce(F.regr_slope("y", "x"), F.lit(0.0)).alias("gain")
    )


#: Costs (kWh) and weights (kg) of six trips.
WEIGHT_EXAMPLE = [(1, 3.1, 3000), (2, 5.2, 5000), (3, 5.5, 5000), (4, 4.9, 5000), (5, 4.0, 4000), (6, 2.9, 3000)]


def weight_example(rows: DataFrame, weight: int = 3000) -> DataFrame:
    """One row: the plain mean, the mean at ``weight``, and the linear fit there."""
    fit = F.regr_intercept("cost", "weight") + F.regr_slope("cost", "weight") * weight
    return rows.agg(F.avg("cost").alias("mean"), F.avg(F.when(F.col("weight") == weight, F.col("cost"))).alias("by_filter"), fit.alias("by_fit"))
