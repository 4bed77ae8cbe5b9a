"""Which stretches have enough trips: sub-trips, supports, supported paths, classes of paths."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ecoroute.functions.paths import path_key
from ecoroute.lineage import cut


def subtrips(vectors: DataFrame, lengths: list[int]) -> DataFrame:
    """(path_key, path, trip_id, start_pos, cost, vehicle_factor) of every stretch of the given lengths."""
    n = F.explode(F.array(*map(F.lit, lengths))).alias("n")
    rows = vectors.select("trip_id", "path", "cost", "vehicle_factor", n).where(F.size("path") >= F.col("n"))
    rows = rows.withColumn("start_pos", F.explode(F.sequence(F.lit(1), F.size("path") - F.col("n") + 1)))
    cut = lambda c: F.slice(c, F.col("start_pos"), F.col("n"))
    return rows.select("trip_id", "start_pos", "vehicle_factor", cut("path").alias("path"), cut("cost").alias("cost")).withColumn("path_key", path_key(F.col("path")))


def support(vectors: DataFrame, lengths: list[int]) -> DataFrame:
    """(path_key, path, n_segments, support).  Paths do not repeat segments, so a trip holds a path at most once and a
    plain count, combined before the shuffle, is the number of trips.  No costs move."""
    return _counted(_stretches(vectors, lengths))


def _stretches(vectors: DataFrame, lengths: list[int]) -> DataFrame:
    """(path_key, path) of every stretch, without costs; ``w``, where there is one, is in how many trips."""
    n = F.explode(F.array(*map(F.lit, lengths))).alias("n")
    weight = [c for c in ("w",) if c in vectors.columns]
    rows = vectors.select("path", *weight, n).where(F.size("path") >= F.col("n"))
    start = F.explode(F.sequence(F.lit(1), F.size("path") - F.col("n") + 1))
    rows = rows.withColumn("start", start).select(F.slice("path", F.col("start"), F.col("n")).alias("path"), *weight)
    return rows.withColumn("path_key", path_key(F.col("path")))


def _counted(rows: DataFrame) -> DataFrame:
    times = F.sum("w") if "w" in rows.columns else F.count(F.lit(1))
    return rows.groupBy("path_key", "path").agg(times.alias("support")).withColumn("n_segments", F.size("path"))


def supported_paths(vectors: DataFrame, beta: int, max_len: int | None = None, min_len: int = 2) -> DataFrame:
    """Paths with at least ``beta`` trips, up to the first level without any (or ``max_len``), level by level: a stretch can only be supported if both stretches that lack
    one of its ends are, so each level counts only those."""
    held = cut(vectors.groupBy("path").agg(F.count(F.lit(1)).alias("w")))  # each level reads the distinct paths, not what made them
    level = cut(_counted(_stretches(held, [min_len])).where(F.col("support") >= beta))
    out = level
    n = min_len
    while n != max_len and not level.isEmpty():
        n += 1
        rows, known = _stretches(held, [n]), level.select("path_key")
        for at in (1, 2):
            rows = rows.withColumn("_k", path_key(F.slice("path", at, n - 1))).join(known.withColumnRenamed("path_key", "_k"), "_k", "left_semi").drop("_k")
        level = cut(_counted(rows).where(F.col("support") >= beta))
        out = out.unionByName(level)
    return out


def extension_index(index: DataFrame) -> DataFrame:
    """(s1, s2, next_segment, support): what can follow two segments so that all three lie on a supported path."""
    three = index.where("n_segments = 3")
    return three.select(*[F.element_at("path", k).alias(n) for k, n in ((1, "s1"), (2, "s2"), (3, "next_segment"))], "support")


def support_tiers(supports: DataFrame, tiers: list[int]) -> DataFrame:
    """For each length: distinct paths, the largest support, and how many reach each tier."""
    at_least = [F.count_if(F.col("support") >= t).alias(f"n_{t}") for t in tiers]
    return supports.groupBy("n_segments").agg(F.count(F.lit(1)).alias("n_paths"), F.max("support").alias("max_support"), *at_least)


def windows(paths: DataFrame, index: DataFrame, key: str = "path_id") -> DataFrame:
    """(key, start, end, window) of the maximal supported stretches of each path, positions from 1.

    The furthest supported end from each start never falls, so a start's stretch is maximal if its end is beyond all
    earlier ends.
    """
    longest = index.agg(F.max("n_segments")).first()[0] or 0
    spans = paths.select(key, "path", F.posexplode("path").alias("at", "_")).select(key, "path", (F.col("at") + 1).alias("start"))
    room = F.least(F.lit(longest), F.size("path") - F.col("start") + 1)
    spans = spans.where(room >= 2).withColumn("n", F.explode(F.sequence(F.lit(2), room)))
    spans = spans.withColumn("window", F.slice("path", F.col("start"), F.col("n"))).withColumn("path_key", path_key(F.col("window")))
    hit = spans.join(index.select("path_key", F.col("path").alias("_known")), "path_key").where("window = _known")
    best = hit.groupBy(key, "start").agg(F.max(F.struct("n", "window")).alias("x"))
    best = best.select(key, "start", (F.col("start") + F.col("x.n") - 1).alias("end"), F.col("x.window").alias("window"))
    earlier = F.max("end").over(Window.partitionBy(key).orderBy("start").rowsBetween(Window.unboundedPreceding, -1))
    return best.withColumn("_e", F.coalesce(earlier, F.lit(0))).where("end > _e").drop("_e")


def chain_check(paths: DataFrame, chains: DataFrame, key: str = "path_id", min_overlap: int = 2) -> DataFrame:
    """(key, n_windows, is_valid, reason): cover, no containment, order, and neighbours sharing ``min_overlap`` segments."""
    order = Window.partitionBy(key).orderBy("start", "end")
    rows = chains.withColumns({"_end": F.lag("end").over(order), "_start": F.lag("start").over(order)})
    shared = F.col("_end") - F.col("start") + 1
    found = rows.groupBy(key).agg(
        F.count(F.lit(1)).alias("n_windows"),
        F.min("start").alias("first"),
        F.max("end").alias("last"),
        F.coalesce(F.min(shared), F.lit(min_overlap)).alias("least_shared"),
        F.coalesce(F.bool_and((F.col("end") > F.col("_end")) & (F.col("start") > F.col("_start"))), F.lit(True)).alias("proper"),
    )
    all_paths = paths.select(key, F.size("path").alias("n")).join(found, key, "left")
    reason: Column = (
        F.when(F.col("n_windows").isNull(), "no supported window")
        .when((F.col("first") > 1) | (F.col("last") < F.col("n")), "not covered")
        .when(~F.col("proper"), "contained window")
        .when(F.col("least_shared") < min_overlap, "overlap too short")
        .otherwise("ok")
    )
    return all_paths.select(key, F.coalesce("n_windows", F.lit(0)).alias("n_windows"), (reason == "ok").alias("is_valid"), reason.alias("reason"))


def from_cover(spans: DataFrame, key: str = "path_id") -> DataFrame:
    """A chain from any cover by windows: ordered by start, contained windows dropped."""
    order = Window.partitionBy(key).orderBy("start", F.col("end").desc()).rowsBetween(Window.unboundedPreceding, -1)
    return spans.withColumn("_e", F.coalesce(F.max("end").over(order), F.lit(0))).where("end > _e").drop("_e")


def classify(paths: DataFrame, index: DataFrame, key: str = "path_id") -> DataFrame:
    """(key, path_class): supported, stitched or sparse."""
    checked = chain_check(paths, windows(paths, index, key), key)
    kind = F.when(F.col("is_valid") & (F.col("n_windows") == 1), "supported").when(F.col("is_valid"), "stitched").otherwise("sparse")
    return checked.select(key, kind.alias("path_class"))


def turn_effect(obs: DataFrame) -> DataFrame:
    """(prev_segment, segment_id, n_trips, mean_mwh): by predecessor, and with a null predecessor over all of them."""
    order = Window.partitionBy("trip_id").orderBy("pos")
    rows = obs.withColumn("prev_segment", F.lag("segment_id").over(order)).where("prev_segment is not null")
    prev, seg = F.col("prev_segment"), F.col("segment_id")
    return rows.groupingSets([[prev, seg], [seg]], prev, seg).agg(F.count(F.lit(1)).alias("n_trips"), F.avg("energy_mwh").alias("mean_mwh"))


def segment_rebates(obs: DataFrame) -> DataFrame:
    """(segment_id, min_mwh) of segments on which some trip gained energy."""
    return obs.groupBy("segment_id").agg(F.min("energy_mwh").alias("min_mwh")).where("min_mwh < 0")


def rebate_bound(obs: DataFrame) -> DataFrame:
    """One row: how many segments can return energy, and the sum of the largest returns."""
    return segment_rebates(obs).agg(F.count(F.lit(1)).alias("n_segments"), F.coalesce(F.sum("min_mwh"), F.lit(0)).alias("bound_mwh"))


def screened_support(vectors: DataFrame, lengths: list[int], beta: int, width: int = 1 << 16, depth: int = 3) -> DataFrame:
    """(path_key, path, n_segments, support) of the stretches with at least ``beta`` trips, behind a count-min screen.

    A first pass counts keys in ``depth`` rows of ``width`` cells, combined before the shuffle; a cell never holds less than
    the trips of a stretch in it, so only stretches with ``beta`` in each of their cells are counted exactly and none that
    is supported is lost.  What is broadcast is bounded by ``width * depth`` cells, whatever the data.
    """
    rows = _stretches(vectors, lengths)
    cell = lambda r: F.pmod(F.xxhash64("path_key", F.lit(r)), F.lit(width))
    cells = rows.select(F.posexplode(F.array(*map(cell, range(depth)))).alias("r", "cell"))
    full = cut(cells.groupBy("r", "cell").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= beta).select("r", "cell"))
    for r in range(depth):
        rows = rows.withColumn("cell", cell(r)).join(F.broadcast(full.where(F.col("r") == r).select("cell")), "cell", "left_semi").drop("cell")
    return _counted(rows).where(F.col("support") >= beta)
