"""Streams of trip rows: revision of a vehicle's regime and factor, sessions, windows, rebates, restarts."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ecoroute.operators import lines

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """A file stream of events."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def split_by_hour(events: DataFrame, folder: str, hours: int = 24) -> None:
    """Events as one file for each span of hours, for replay in event time."""
    span = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / (3600 * hours))
    rows = events.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("_span", span)
    rows.repartitionByRange("_span").sortWithinPartitions("ts").write.partitionBy("_span").parquet(folder)


def hourly(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Count and sum of values in tumbling hours; rows later than the watermark are dropped."""
    win = F.window("ts", "1 hour")
    return events.withWatermark("ts", late).groupBy(win.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select("w.start", "n", "total")


def sliding(events: DataFrame, late: str = "2 hours") -> DataFrame:
    win = F.window("ts", "2 hours", "1 hour")
    return events.withWatermark("ts", late).groupBy(win.alias("w"), "event_type").agg(F.avg("value").alias("mean")).select("w.start", "event_type", "mean")


def sessions(events: DataFrame, gap: str = "24 hours", late: str = "2 hours") -> DataFrame:
    """Trips as sessions: a vehicle's rows with no gap beyond ``gap``."""
    s = F.session_window("ts", gap)
    return events.withWatermark("ts", late).groupBy("user_id", s.alias("s")).agg(F.count(F.lit(1)).alias("n_steps")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n_steps")


def once(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Rows sent again within the watermark go."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def starts_with_ends(starts: DataFrame, ends: DataFrame, within: str = "4 hours") -> DataFrame:
    """Each start event with the end events of the same vehicle that follow within a time: stream-stream interval join."""
    a = starts.withWatermark("ts", "1 hour").select(F.col("user_id"), F.col("ts").alias("start_ts"))
    b = ends.withWatermark("ts", "1 hour").select(F.col("user_id").alias("_u"), F.col("ts").alias("end_ts"))
    near = (F.col("user_id") == F.col("_u")) & (F.col("end_ts") > F.col("start_ts")) & (F.col("end_ts") <= F.col("start_ts") + F.expr(f"interval {within}"))
    return a.join(b, near).drop("_u")


def rebates(rows: DataFrame) -> DataFrame:
    """Smallest energy and number of trips for each segment: mergeable, so batches update it in place."""
    return rows.groupBy("segment_id").agg(F.min("energy_mwh").alias("min_mwh"), F.count(F.lit(1)).alias("n"))


REVISED = "trip_id long, pos int, regime int, vf double, dist double, total_mwh double"
_STATE = "cost array<double>, early map<int, double>"


def revise(rows: DataFrame, signature_rows: list[lines.Regime], timeout_ms: int | None = None) -> DataFrame:
    """For each trip on one known path, after every new segment: regime, factor and whole energy as its costs so far say.

    ``rows``: (trip_id, pos, energy_mwh) of a stream, in any order: the state is the costs so far, no longer than the path,
    and the rows that came before one that they wait for; a row that was sent before is passed over.  With ``timeout_ms``, a
    trip whose next row does not come within that time is forgotten.
    """
    n = len(signature_rows[0].base)

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        cost, early = (list(state.get[0]), dict(state.get[1])) if state.exists else ([], {})
        got = pd.concat(list(batches))
        for pos, energy in zip(got["pos"].tolist(), got["energy_mwh"].tolist(), strict=True):
            if len(cost) < pos <= n:
                early.setdefault(int(pos), float(energy))
        out = []
        while len(cost) + 1 in early:
            cost.append(early.pop(len(cost) + 1))
            if (pos := len(cost)) >= 2:
                c = np.array(cost)
                at, vf = lines.locate(c, signature_rows)
                r = signature_rows[at]
                out.append((key[0], pos, at, vf, float(lines.distance(c, r.base[:pos], r.slope[:pos])), float((r.base + vf * r.slope).sum())))
        if len(cost) >= n:
            state.remove()
        else:
            state.update((cost, early))
            if timeout_ms is not None:
                state.setTimeoutDuration(timeout_ms)
        yield pd.DataFrame(out, columns=["trip_id", "pos", "regime", "vf", "dist", "total_mwh"])

    timeout = GroupStateTimeout.NoTimeout if timeout_ms is None else GroupStateTimeout.ProcessingTimeTimeout
    return rows.groupBy("trip_id").applyInPandasWithState(step, REVISED, _STATE, "append", timeout)


def attach(stream: DataFrame, network: DataFrame) -> DataFrame:
    """Stream rows with what the network says of their segment: a stream-static join; rows of unknown segments stay."""
    return stream.join(network.select("segment_id", "src", "dst", "length_m"), "segment_id", "left")


def keep_rebates(stream: DataFrame, checkpoint: str, table: str) -> None:
    """Rebates of all that has come, held in a Parquet table: each batch's minima and counts are merged with the last
    version, and a version is named by its batch, so that a batch that is run again writes the same one."""
    spark = stream.sparkSession

    def upsert(rows: DataFrame, batch: int) -> None:
        new = rebates(rows)
        if batch:
            new = new.unionByName(spark.read.parquet(f"{table}/version={batch - 1}"))
        merged = new.groupBy("segment_id").agg(F.min("min_mwh").alias("min_mwh"), F.sum("n").alias("n"))
        merged.write.mode("overwrite").parquet(f"{table}/version={batch}")

    query = stream.writeStream.foreachBatch(upsert).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()


def run_once(stream: DataFrame, checkpoint: str, sink: str, mode: str = "append") -> None:
    """All that is there, written as Parquet with exactly-once bookkeeping; a second call goes on where the first ended."""
    query = stream.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", checkpoint).option("path", sink).trigger(availableNow=True).start()
    query.awaitTermination()
