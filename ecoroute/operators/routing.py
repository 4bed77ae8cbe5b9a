"""Classic routing baselines: label setting, negative-safe relaxation, fastest, shortest, driver's choice, Pareto."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ecoroute.lineage import cut

#: label_setting holds a network in the driver; larger ones go to ``relax``.
MAX_SEGMENTS = 2_000_000


class NegativeWeight(ValueError):
    """Label setting was asked to follow a segment of negative weight."""


def label_setting(network: DataFrame, weight: str, origin: int, target: int) -> tuple[float, list[int]] | None:
    """(cost, path) by settling the nearest node first; refuses negative weights."""
    rows = network.select("segment_id", "src", "dst", F.col(weight).alias("w")).limit(MAX_SEGMENTS + 1).collect()
    if len(rows) > MAX_SEGMENTS:
        raise ValueError("the network is too large for the driver; use relax")
    if any(r["w"] < 0 for r in rows):
        raise NegativeWeight("label setting needs weights of zero or more; use relax")
    out: dict[int, list] = {}
    for r in rows:
        out.setdefault(r["src"], []).append((r["segment_id"], r["dst"], r["w"]))
    heap, settled = [(0.0, [], origin)], set()
    while heap:
        cost, path, node = heapq.heappop(heap)
        if node == target:
            return cost, path
        if node in settled:
            continue
        settled.add(node)
        for segment, there, w in out.get(node, []):
            if there not in settled:
                heapq.heappush(heap, (cost + w, [*path, segment], there))
    return None


def relax(network: DataFrame, weight: str, origins: DataFrame, max_rounds: int | None = None) -> DataFrame:
    """(origin, node, cost, path): least costs from every origin by rounds of join and minimum; weights may be negative.

    ``origins``: (origin).  A cost that still falls after as many rounds as there are nodes is a negative cycle: ValueError.
    """
    edges = network.select("src", "dst", "segment_id", F.col(weight).cast("double").alias("w"))
    rounds = max_rounds or network.select("src").union(network.select("dst")).distinct().count()
    empty = F.array().cast("array<int>")
    best = origins.select("origin", F.col("origin").alias("node"), F.lit(0.0).alias("cost"), empty.alias("path"))
    for n in range(rounds + 1):
        step = best.join(edges, best["node"] == edges["src"]).select(
            "origin", F.col("dst").alias("node"), (F.col("cost") + F.col("w")).alias("cost"), F.concat("path", F.array("segment_id")).alias("path")
        )
        new = best.unionByName(step).groupBy("origin", "node").agg(F.min(F.struct("cost", F.size("path").alias("n"), "path")).alias("x"))
        new = cut(new.select("origin", "node", "x.cost", "x.path"))
        same = new.join(best.select("origin", "node", F.col("cost").alias("_c")), ["origin", "node"], "left")
        if same.where("_c is null or cost < _c - 1e-9").isEmpty():
            return new
        best = new
    if max_rounds:
        return best
    raise ValueError("negative cycle")


def timed(network: DataFrame, speeds: DataFrame | None = None) -> DataFrame:
    """The network with ``seconds``: at free speed, or at the given (segment_id, speed) where known."""
    if speeds is None:
        return network.withColumn("seconds", F.col("length_m") / F.col("free_speed"))
    rows = network.join(speeds.select("segment_id", "speed"), "segment_id", "left")
    return rows.withColumn("seconds", F.col("length_m") / F.coalesce("speed", "free_speed")).drop("speed")


def fastest(network: DataFrame, origins: DataFrame, speeds: DataFrame | None = None) -> DataFrame:
    return relax(timed(network, speeds), "seconds", origins)


def shortest(network: DataFrame, origins: DataFrame) -> DataFrame:
    return relax(network, "length_m", origins)


def driver_choice(vectors: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, path, energy_mwh): the stretch that the query's own trip drove; queries: query_id, trip_id, start_pos, n."""
    rows = queries.join(vectors, "trip_id")
    part = lambda c: F.slice(c, F.col("start_pos"), F.col("n"))
    total = F.aggregate(part("cost"), F.lit(0.0), lambda s, x: s + x)
    return rows.select("query_id", part("path").alias("path"), total.alias("energy_mwh"))


def pareto(network: DataFrame, first: str, second: str, origin: int, max_segments: int = 8) -> DataFrame:
    """(node, a, b, path): paths from ``origin`` that no other beats in both weights, grown round by round."""
    edges = network.select("src", "dst", "segment_id", F.col(first).cast("double").alias("wa"), F.col(second).cast("double").alias("wb"))
    empty = F.array().cast("array<int>")
    front = network.sparkSession.range(1).select(F.lit(origin).alias("node"), F.lit(0.0).alias("a"), F.lit(0.0).alias("b"), empty.alias("path"))
    for _ in range(max_segments):
        step = front.join(edges, front["node"] == edges["src"]).where(~F.array_contains("path", F.col("segment_id")))
        step = step.select(F.col("dst").alias("node"), F.col("a") + F.col("wa"), F.col("b") + F.col("wb"), F.concat("path", F.array("segment_id"))).toDF("node", "a", "b", "path")
        every = front.unionByName(step).groupBy("node", "a", "b").agg(F.min("path").alias("path"))
        other = every.select(F.col("node").alias("_n"), F.col("a").alias("_a"), F.col("b").alias("_b"))
        worse = (F.col("node") == F.col("_n")) & (F.col("_a") <= F.col("a")) & (F.col("_b") <= F.col("b")) & ((F.col("_a") < F.col("a")) | (F.col("_b") < F.col("b")))
        front = cut(every.join(other, worse, "left_anti"))
    return front
