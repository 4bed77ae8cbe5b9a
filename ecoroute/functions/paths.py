"""Paths as arrays of segment ids without repeats."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def union_paths(a: Column, b: Column) -> Column:
    """All segments of both, in the order of first appearance."""
    return F.array_distinct(F.concat(a, b))


def is_subpath(p: Column, q: Column, contiguous: bool = True) -> Column:
    """Whether ``p`` lies in ``q``: as an unbroken stretch, or as a set."""
    if not contiguous:
        return F.size(F.array_except(p, q)) == 0
    starts = F.sequence(F.lit(1), F.greatest(F.size(q) - F.size(p) + 1, F.lit(1)))
    return (F.size(p) <= F.size(q)) & F.exists(starts, lambda i: F.slice(q, i, F.size(p)) == p)


def path_key(path: Column) -> Column:
    """A long to join and shuffle by; equal keys are compared as arrays afterwards."""
    return F.xxhash64(path)


def label(path: Column) -> Column:
    return F.concat_ws("-", F.transform(path, lambda x: x.cast("string")))


def endpoints(paths: DataFrame, network: DataFrame, path: str = "path") -> DataFrame:
    """``paths`` with src and dst nodes; the network joins twice on single segments."""
    ends = network.select("segment_id", F.col("src").alias("_s"), F.col("dst").alias("_d"))
    first = ends.select(F.col("segment_id").alias("_first"), F.col("_s").alias("src"))
    last = ends.select(F.col("segment_id").alias("_last"), F.col("_d").alias("dst"))
    return (
        paths.withColumns({"_first": F.element_at(path, 1), "_last": F.element_at(path, -1)})
        .join(first, "_first", "left")
        .join(last, "_last", "left")
        .drop("_first", "_last")
    )


def linked(paths: DataFrame, network: DataFrame, key: str = "path_id", path: str = "path", simple: bool = True) -> DataFrame:
    """(key, is_linked): each segment starts where the one before ended, exists, and (``simple``) none repeats."""
    once = F.size(F.array_distinct(path)) == F.size(path) if simple else F.lit(True)
    rows = paths.select(key, F.posexplode(path).alias("pos", "segment_id"), once.alias("once"))
    rows = rows.join(network.select("segment_id", "src", "dst"), "segment_id", "left")
    ahead = rows.select(key, (F.col("pos") - 1).alias("pos"), F.col("src").alias("next_src"))
    ok = F.col("dst").isNotNull() & (F.col("next_src").isNull() | (F.col("next_src") == F.col("dst")))
    return rows.join(ahead, [key, "pos"], "left").groupBy(key).agg(F.bool_and(ok & F.col("once")).alias("is_linked"))
