"""Accuracy and saving measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def abs_error(estimate: Column, truth: Column) -> Column:
    return F.abs(estimate - truth)


def relative_error(error: Column, truth: Column) -> Column:
    """Null for a truth of zero, which averages then leave out."""
    return F.try_divide(error, F.abs(truth))


def histogram_error(truths: DataFrame, histogram: DataFrame) -> DataFrame:
    """(path_key, trip_id, error): weighted distance of the bins' middles from each trip's total."""
    mid = (F.col("lo") + F.col("hi")) / 2
    rows = truths.join(histogram.drop("path"), "path_key")
    return rows.groupBy("path_key", "trip_id").agg(F.sum(F.col("weight") * F.abs(mid - F.col("total_mwh"))).alias("error"))


def error_summary(rows: DataFrame, *keys: str) -> DataFrame:
    """``rows``: error, truth.  Mean and median relative error, the ratio of sums, and how many truths were zero."""
    rel = relative_error(F.col("error"), F.col("truth"))
    return rows.groupBy(*keys).agg(
        F.count(F.lit(1)).alias("n_rows"),
        F.count_if(F.col("truth") == 0).alias("n_zero"),
        F.avg(rel).alias("avg_relative_error"),
        F.percentile(rel, 0.5).alias("median_relative_error"),
        F.try_divide(F.sum("error"), F.sum(F.abs("truth"))).alias("error_of_sums"),
    )


def saving(rows: DataFrame, selected: str, other: str) -> DataFrame:
    """One row: 1 - selected / other as a ratio of sums and as a mean of ratios, and the share of pairs that got cheaper."""
    s, o = F.col(selected), F.col(other)
    return rows.agg(
        F.count(F.lit(1)).alias("n_pairs"),
        (1 - F.try_divide(F.sum(s), F.sum(o))).alias("saving_of_sums"),
        F.avg(1 - F.try_divide(s, o)).alias("mean_saving"),
        F.avg((s < o).cast("double")).alias("share_cheaper"),
    )


def coverage(answers: DataFrame, value: str, *keys: str) -> DataFrame:
    return answers.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_requests"), F.avg(F.col(value).isNotNull().cast("double")).alias("coverage"))


def route_measures(routes: DataFrame, network: DataFrame, key: str = "query_id") -> DataFrame:
    """(key, length_m, duration_s) at free speed."""
    rows = routes.select(key, F.explode("path").alias("segment_id")).join(network, "segment_id")
    return rows.groupBy(key).agg(F.sum("length_m").alias("length_m"), F.sum(F.col("length_m") / F.col("free_speed")).alias("duration_s"))


def purity(labelled: DataFrame) -> DataFrame:
    """(path_key, purity): share of trips whose true regime is the commonest of their found regime."""
    cells = labelled.groupBy("path_key", "regime", "regime_true").agg(F.count(F.lit(1)).alias("n"))
    best = cells.groupBy("path_key", "regime").agg(F.max("n").alias("best"), F.sum("n").alias("n"))
    return best.groupBy("path_key").agg((F.sum("best") / F.sum("n")).alias("purity"))
