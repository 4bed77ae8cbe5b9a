"""The given tables, and trips and networks derived from them.

``order_trips``: an order is a trip on a ring of 25 nodes (the nations); its lines, in a total order, are its steps.
``event_trips``: a user's events are one long walk on a ring of 160 nodes.
Energies come from the physics of :mod:`ecoroute.functions.physics` with small noise: they test the implementation.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ecoroute.functions import physics

ORDER_RING, EVENT_RING = 25, 160


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _length(segment: Column, step: Column) -> Column:
    return (400 + 50 * ((7 * segment) % 12) * step).cast("double")


def ring_network(spark: SparkSession, nodes: int = ORDER_RING) -> DataFrame:
    """Segments of a ring with steps of one and two nodes; free speed is that of the first regime."""
    seg = spark.range(2 * nodes).select(F.col("id").cast("int").alias("segment_id"))
    step, src = F.col("segment_id") % 2 + 1, F.floor(F.col("segment_id") / 2).cast("int")
    return seg.select(
        "segment_id",
        src.alias("src"),
        ((src + step) % nodes).cast("int").alias("dst"),
        _length(F.col("segment_id"), step).alias("length_m"),
        (8 + (5 * F.col("segment_id")) % 11 + 2 * (F.col("segment_id") % 3)).cast("double").alias("free_speed"),
        step.cast("int").alias("ring_step"),
    )


def nation_network(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ring with the nations as its nodes."""
    nodes = load(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("src"), F.explode(F.array(F.lit(1), F.lit(2))).alias("step"))
    seg = nodes.withColumn("segment_id", 2 * F.col("src") + F.col("step") - 1)
    return seg.select(
        "segment_id",
        "src",
        ((F.col("src") + F.col("step")) % ORDER_RING).alias("dst"),
        _length(F.col("segment_id"), F.col("step")).alias("length_m"),
        (8 + (5 * F.col("segment_id")) % 11 + 2 * (F.col("segment_id") % 3)).cast("double").alias("free_speed"),
        F.col("step").alias("ring_step"),
    )


def _whole(c: Column) -> Column:
    """``round`` to a long, half away from zero, without the decimal that it goes through for each row."""
    size = F.abs(c)
    return (F.signum(c) * F.when(size < 0.5, 0.0).otherwise(F.floor(size + 0.5))).cast("long")


def _walk(rows: DataFrame, order: Window, nodes: int, noise: Column) -> DataFrame:
    """Adds node, segment, motion and energy to rows with trip_id, step, start, z, mass."""
    before = F.coalesce(F.sum("step").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = rows.withColumns(
        {
            "pos": F.row_number().over(order),
            "src": ((F.col("start") + before) % nodes).cast("int"),
            "turn": F.coalesce(F.lag("step").over(order) != F.col("step"), F.lit(False)),
        }
    )
    seg, z = (2 * F.col("src") + F.col("step") - 1).cast("int"), F.col("z")
    rows = rows.withColumn("segment_id", seg).withColumns(
        {
            "length_m": _length(F.col("segment_id"), F.col("step")),
            "speed": (8 + (5 * F.col("segment_id")) % 11 + 2 * ((F.col("segment_id") + 2 * z) % 3)).cast("double"),
            "accel": ((3 * F.col("segment_id") + 5 * z) % 9 - 3) / F.lit(20.0) + F.when(F.col("turn"), 0.05).otherwise(0.0),
            "efficiency": F.lit(0.80) + F.lit(0.05) * z,
        }
    )
    rows = rows.withColumns({"duration_s": F.col("length_m") / F.col("speed"), "vehicle_factor": physics.vehicle_factor(F.col("mass"), F.col("efficiency"))})
    base = F.lit(0.5 * physics.C_AIR) * (3 + z) * F.lit(physics.RHO) * F.col("length_m") * F.col("speed") * F.col("speed") / F.col("efficiency")
    slope = F.col("length_m") * (F.col("accel") + F.lit(physics.C_RR * physics.G))
    kwh = (base + F.col("vehicle_factor") * slope) * noise / physics.JOULES
    return rows.select(
        "trip_id",
        "vehicle_id",
        "started_at",
        z.cast("int").alias("regime_true"),
        "pos",
        "segment_id",
        "src",
        ((F.col("src") + F.col("step")) % nodes).cast("int").alias("dst"),
        "length_m",
        "speed",
        "accel",
        "duration_s",
        "vehicle_factor",
        _whole(kwh * 1e6).alias("energy_mwh"),
    )


def order_trips(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of trips from lineitem, orders and customer: one shuffle by order, which the window then reuses."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_shipdate", "l_partkey", "l_suppkey", "l_quantity", "l_discount")
    orders = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    z = F.when(F.col("o_orderstatus") == "F", 0).when(F.col("o_orderstatus") == "O", 1).otherwise(2)
    rows = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(
        F.col("l_orderkey").alias("trip_id"),
        F.col("o_custkey").alias("vehicle_id"),
        F.col("o_orderdate").cast("timestamp").alias("started_at"),
        z.alias("z"),
        F.col("c_nationkey").alias("start"),
        (1 + F.col("l_suppkey") % 2).cast("int").alias("step"),
        "l_linenumber",
        "l_shipdate",
        "l_partkey",
        "l_suppkey",
        "l_quantity",
        "l_discount",
    )
    order = Window.partitionBy("trip_id").orderBy("l_linenumber", "l_shipdate", "l_partkey", "l_suppkey")
    rows = rows.withColumn("mass", 2500 + 15 * F.sum("l_quantity").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    return _walk(rows, order, ORDER_RING, 1 + F.lit(0.4) * (F.col("l_discount") - F.lit(0.05)))


def event_steps(events: DataFrame) -> DataFrame:
    """An event's step, start and vehicle: also for streams."""
    user = F.col("user_id")
    k = F.get_json_object("props", "$.k").cast("int")
    return events.select(
        user.alias("trip_id"),
        user.alias("vehicle_id"),
        F.col("ts").cast("timestamp").alias("started_at"),
        (user % 3).cast("int").alias("z"),
        (user % 8).cast("int").alias("start"),
        F.when((F.col("event_type") == "error") & (k < 20), 2).otherwise(1).alias("step"),
        (2500 + 25 * ((37 * user) % 160)).cast("double").alias("mass"),
        "event_id",
        "value",
    )


def event_trips(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of long walks from events."""
    order = Window.partitionBy("trip_id").orderBy("started_at", "event_id")
    noise = 1 + F.lit(0.08) * (F.least(F.col("value"), F.lit(200.0)) / 200 - 0.25)
    return _walk(event_steps(load(spark, sf_dir, "events")), order, EVENT_RING, noise)


def to_vectors(obs: DataFrame) -> DataFrame:
    """One row for each trip: path and costs as arrays in the order driven; null energies make a trip unusable."""
    step = F.struct("pos", "segment_id", F.col("energy_mwh").cast("double").alias("cost"), "duration_s", "length_m")
    rows = obs.groupBy("trip_id").agg(
        F.first("vehicle_id").alias("vehicle_id"),
        F.min("started_at").alias("started_at"),
        F.first("regime_true").alias("regime_true"),
        F.first("vehicle_factor").alias("vehicle_factor"),
        F.sort_array(F.collect_list(step)).alias("steps"),
        F.bool_and(F.col("energy_mwh").isNotNull()).alias("whole"),
    )
    return rows.where("whole").select(
        "trip_id",
        "vehicle_id",
        "started_at",
        "regime_true",
        "vehicle_factor",
        F.col("steps.segment_id").alias("path"),
        F.col("steps.cost").alias("cost"),
        F.col("steps.duration_s").alias("duration_s"),
        F.col("steps.length_m").alias("length_m"),
    )


def to_log(obs: DataFrame) -> DataFrame:
    """(trip_id, vehicle_factor, path, cost, whole): of ``to_vectors`` what mining, fits and bounds take, unusable trips
    (not ``whole``) too."""
    step = F.struct("pos", "segment_id", F.col("energy_mwh").cast("double").alias("cost"))
    rows = obs.groupBy("trip_id").agg(
        F.first("vehicle_factor").alias("vehicle_factor"), F.sort_array(F.collect_list(step)).alias("steps"), F.bool_and(F.col("energy_mwh").isNotNull()).alias("whole")
    )
    return rows.select("trip_id", "vehicle_factor", F.col("steps.segment_id").alias("path"), F.col("steps.cost").alias("cost"), "whole")


def whole_trips(log: DataFrame) -> DataFrame:
    """(trip_id, path, cost, vehicle_factor) of a log's usable trips."""
    return log.where("whole").select("trip_id", "path", "cost", "vehicle_factor")


def steps_of(log: DataFrame) -> DataFrame:
    """(trip_id, vehicle_factor, segment_id, energy_mwh): a log's steps as rows again."""
    rows = log.select("trip_id", "vehicle_factor", F.explode(F.arrays_zip(F.col("path").alias("segment_id"), F.col("cost").alias("energy_mwh"))).alias("s"))
    return rows.select("trip_id", "vehicle_factor", "s.segment_id", F.col("s.energy_mwh").cast("long").alias("energy_mwh"))
