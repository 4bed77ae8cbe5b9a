"""Sharding on a consistent-hash ring with virtual nodes and bounded loads.

Each shard has ``vnodes`` points on a ring of 64-bit hashes; a key belongs to the next point clockwise.  Law ``rows``
bounds the loads: shards take as many rows as an exact split allows (counts at most one apart), and keys that find
their shard full go on clockwise to the next point with room.  The key is the text's hash, so equal texts stand at one
place and stay together unless their shard fills.  Law ``key`` is the plain ring over doc_id: doc_id and the number of
shards decide, and one more shard takes rows only into itself.

Overflow is settled between points, not rows: rows per arc (vnodes * shards numbers) decide on the driver which ranks
of an arc go where, and a row learns its rank from one range-partitioned sort, whose last key is doc_id, so that a
third of all rows with one text is still spread over tasks.

Defined results: null text has no bytes, hashes as '' and so is equal to it; null ids sort first; rows that repeat get
slots of their own; empty tables give empty tables; columns beside ``doc_id`` and ``text`` are dropped.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import Counter

import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ecoroute.llm.common import cut, parts_for, whole_text

_HALF = 1 << 63
#: Points are looked up by the first bits of a hash.
_TOP = 12


def ring(shards: int, vnodes: int = 64) -> list[tuple[int, int]]:
    """(point, shard), rising; a shard's points do not depend on the number of shards."""
    return sorted((xxhash.xxh64_intdigest(f"shard {s} point {v}".encode()) - _HALF, s) for s in range(shards) for v in range(vnodes))


def _arc_pieces(spark: SparkSession, points: list[int]) -> DataFrame:
    """(top, low, high, arc): the arcs cut at the borders of the hash's first bits; a few thousand rows at most."""
    rows, step = [], 1 << (64 - _TOP)
    for top in range(1 << _TOP):
        lo, end = top * step - _HALF, (top + 1) * step - _HALF - 1
        k = bisect_left(points, lo)
        while lo <= end:
            hi = min(points[k], end) if k < len(points) else end
            rows.append((top, lo, hi, k % len(points)))
            lo, k = hi + 1, k + 1
    return spark.createDataFrame(rows, "top int, low long, high long, arc int")


def _with_arc(rows: DataFrame, position: str, points: list[int]) -> DataFrame:
    top = (F.shiftrightunsigned(F.col(position), 64 - _TOP).cast("int") + (1 << (_TOP - 1))) % (1 << _TOP)
    pieces = _arc_pieces(rows.sparkSession, points)
    near = (F.col("_top") == F.col("top")) & F.col(position).between(F.col("low"), F.col("high"))
    return rows.withColumn("_top", top).join(F.broadcast(pieces), near).drop("_top", "top", "low", "high")


def place(arc_rows: dict[int, int], owner: list[int], capacity: list[int]) -> list[tuple[int, int, int, int, int]]:
    """(arc, first rank, last rank, shard, first slot): arcs clockwise, each filling its shard, then the next with room."""
    room, taken, out = list(capacity), Counter(), []
    for arc in range(len(owner)):
        at, left, k = 0, arc_rows.get(arc, 0), arc
        while left:
            s = owner[k % len(owner)]
            if n := min(left, room[s]):
                out.append((arc, at, at + n - 1, s, taken[s]))
                at, left = at + n, left - n
                room[s] -= n
                taken[s] += n
            k += 1
    return out


def even(total: int, shards: int) -> list[int]:
    """Capacities that split ``total`` with counts at most one apart."""
    return [total // shards + (s < total % shards) for s in range(shards)]


def ranked(rows: DataFrame, by: list[str], parts: int) -> DataFrame:
    """``rows`` with ``rank``, from 0, in the order of ``by``: one range-partitioned sort and one count per partition."""
    place_in_file = F.monotonically_increasing_id()
    sorted_rows = rows.repartitionByRange(parts, *by).sortWithinPartitions(*by).withColumn("_at", place_in_file)
    held = cut(sorted_rows, "ranked")
    part, inside = F.shiftright("_at", 33), F.col("_at").bitwiseAND((1 << 33) - 1)
    counts = sorted(tuple(r) for r in held.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect())  # as many as partitions
    starts, at = [], 0
    for p, n in counts:
        starts.append((p, at))
        at += n
    table = F.broadcast(rows.sparkSession.createDataFrame(starts, "_p long, _start long"))
    return held.withColumn("_p", part).withColumn("_in", inside).join(table, "_p").withColumn("rank", F.col("_start") + F.col("_in")).drop("_p", "_in", "_at", "_start")


def _sized(docs: DataFrame) -> DataFrame:
    text = whole_text()
    return docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("_pos"))


def shard_rows(docs: DataFrame, shards: int = 8, vnodes: int = 64) -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot) by law ``rows``."""
    points = ring(shards, vnodes)
    keyed = _with_arc(_sized(docs), "_pos", [p for p, _ in points])
    total = docs.count()
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), parts_for(total, 1_000_000))
    held = ranked(keyed, ["arc", "_pos", "doc_id"], parts)
    arcs = {r["arc"]: (r["n"], r["first"]) for r in held.groupBy("arc").agg(F.count(F.lit(1)).alias("n"), F.min("rank").alias("first")).collect()}
    placed = place({a: n for a, (n, _) in arcs.items()}, [s for _, s in points], even(total, shards))
    rows = [(a, arcs[a][1] + lo, arcs[a][1] + hi, s, slot) for a, lo, hi, s, slot in placed]
    table = F.broadcast(docs.sparkSession.createDataFrame(rows, "_arc int, _lo long, _hi long, shard int, _slot long"))
    inside = (F.col("arc") == F.col("_arc")) & F.col("rank").between(F.col("_lo"), F.col("_hi"))
    found = held.join(table, inside)
    return found.select("doc_id", "size", "text_crc32", "shard", (F.col("_slot") + F.col("rank") - F.col("_lo")).alias("slot"))


def _ring_shard(rows: DataFrame, shards: int, vnodes: int, name: str) -> DataFrame:
    points = ring(shards, vnodes)
    owner = F.array(*[F.lit(s) for _, s in points])
    return _with_arc(rows, "_pos", [p for p, _ in points]).withColumn(name, F.element_at(owner, F.col("arc") + 1)).drop("arc")


def shard_keys(docs: DataFrame, shards: int = 8, vnodes: int = 64) -> DataFrame:
    """(doc_id, size, text_crc32, shard, grown_shard) by law ``key``: grown_shard is where one more shard would put it."""
    rows = _sized(docs).withColumn("_pos", F.xxhash64("doc_id"))
    return _ring_shard(_ring_shard(rows, shards, vnodes, "shard"), shards + 1, vnodes, "grown_shard").drop("_pos")


def moved_share(before: DataFrame, after: DataFrame, key: Column | str = "doc_id") -> DataFrame:
    """One row: rows, and the share that changed shard between two placements of the same unique keys."""
    return before.select(key, F.col("shard").alias("a")).join(after.select(key, F.col("shard").alias("b")), key).agg(
        F.count(F.lit(1)).alias("n_rows"), F.avg((F.col("a") != F.col("b")).cast("double")).alias("moved_share")
    )
