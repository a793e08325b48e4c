"""Streams: window counts, sessions, and matching of trips as they close."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import DoubleType, IntegerType, LongType, StructField, StructType

from roadmatch.config import MatchConfig
from roadmatch.operators import additional
from roadmatch.plans.lineage import settled, shared_folder

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def _times(ev: DataFrame, late: str) -> DataFrame:
    return ev.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def tumbling(ev: DataFrame, late: str = "1 hour") -> DataFrame:
    return _times(ev, late).groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sliding(ev: DataFrame, late: str = "1 hour") -> DataFrame:
    return _times(ev, late).groupBy(F.window("ts", "1 hour", "15 minutes")).agg(F.count("*").alias("n"))


def sessions(ev: DataFrame, late: str = "1 hour", gap: str = "24 hours") -> DataFrame:
    return _times(ev, late).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))


def deduplicated(ev: DataFrame, late: str = "1 hour") -> DataFrame:
    return _times(ev, late).dropDuplicatesWithinWatermark(["event_id"])


def run_to_end(out: DataFrame, mode: str = "complete", checkpoint: str | None = None) -> DataFrame:
    """Process what is there, in micro-batches, and give the sink's rows."""
    spark = out.sparkSession
    folder, check = shared_folder(spark, "sink"), checkpoint or shared_folder(spark, "stream")
    if mode == "append":
        q = out.writeStream.format("parquet").option("path", folder).option("checkpointLocation", check).outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(out.schema).parquet(folder)
    last: list[DataFrame] = []

    def keep(rows: DataFrame, _: int) -> None:
        last[:] = [settled(rows, "sink")]

    q = out.writeStream.foreachBatch(keep).option("checkpointLocation", check).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return last[0] if last else spark.createDataFrame([], out.schema)


def replay(spark: SparkSession, sf_dir: str, plan: Callable[[DataFrame], DataFrame], files: int = 4) -> DataFrame:
    """Run a streaming plan over the events, cut in time order into files that arrive one by one.

    Sessions are given once the watermark has passed their end; the last of a
    user may still be open when the events end.
    """
    folder = shared_folder(spark, "events")
    ev = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")
    cuts = ev.select(F.unix_micros("ts").cast("double").alias("t")).approxQuantile("t", [i / files for i in range(1, files)], 0.001)
    bounds = [None, *cuts, None]
    for lo, hi in zip(bounds[:-1], bounds[1:], strict=True):  # the source reads files by the time of writing
        t = F.unix_micros("ts")
        part = ev.where((F.lit(True) if lo is None else t > int(lo)) & (F.lit(True) if hi is None else t <= int(hi)))
        part.coalesce(1).write.mode("append").parquet(folder)
    return run_to_end(plan(read_events(spark, folder)), "append" if plan is sessions else "complete")


TRIP = StructType([StructField(n, t) for n, t in (("trip_id", LongType()), ("seq", IntegerType()), ("x", DoubleType()), ("y", DoubleType()))])
STATE = StructType([StructField(n, t) for n, t in (("t", LongType()), ("x", DoubleType()), ("y", DoubleType()))])


class TripAssembler(StatefulProcessor):
    """Holds a user's fixes until most_fixes of them, or a gap, closes the trip."""

    def __init__(self, most_fixes: int = 6, gap_ms: int = 86_400_000):
        self.most, self.gap = most_fixes, gap_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.fixes = handle.getListState("fixes", STATE)
        self.count = handle.getValueState("count", StructType([StructField("n", LongType())]))

    def close_trip(self, user: int) -> pd.DataFrame:
        rows = sorted(self.fixes.get()) if self.fixes.exists() else []
        n = self.count.get()[0] if self.count.exists() else 0
        self.fixes.clear()
        self.count.update((n + 1,))
        return pd.DataFrame([(user * 1000 + n, i, r[1], r[2]) for i, r in enumerate(rows)], columns=TRIP.names)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        new = pd.concat(list(rows)).sort_values(["ts", "event_id"])
        held = list(self.fixes.get()) if self.fixes.exists() else []
        for t, x, y in zip(new["ts"].astype("int64") // 1_000_000, new["x"], new["y"], strict=True):
            if held and (len(held) >= self.most or t - held[-1][0] > self.gap):
                self.fixes.put(held)
                yield self.close_trip(key[0])
                held = []
            held.append((int(t), float(x), float(y)))
        if len(held) >= self.most:
            self.fixes.put(held)
            yield self.close_trip(key[0])
        elif held:
            self.fixes.put(held)
            self.handle.registerTimer(held[-1][0] + self.gap)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        held = sorted(self.fixes.get()) if self.fixes.exists() else []
        if held and held[-1][0] + self.gap <= expiredTimerInfo.getExpiryTimeInMs():
            yield self.close_trip(key[0])

    def close(self) -> None:
        pass


def assemble(located: DataFrame, late: str = "1 hour", most_fixes: int = 6) -> DataFrame:
    """Stream of event_id, user_id, ts, x, y to fixes of closed trips."""
    rows = located.withWatermark("ts", late)
    return rows.groupBy("user_id").transformWithStateInPandas(TripAssembler(most_fixes), outputStructType=TRIP, outputMode="Append", timeMode="EventTime")


def match_stream(closed: DataFrame, vertices: DataFrame, edges: DataFrame, segments: DataFrame, weights: DataFrame, cfg: MatchConfig, sink: str, checkpoint: str):
    """Match the fixes of closed trips (trip_id, seq, x, y) batch by batch with a learned model; appends paths to sink.

    Each batch has its own folder, overwritten if the batch is run again.
    """

    def one(rows: DataFrame, batch_id: int) -> None:
        fixes = settled(rows.select("trip_id", "seq", F.lit(None).cast("timestamp").alias("ts"), "x", "y"), "closed")
        additional.match(fixes, vertices, edges, segments, weights, cfg).write.mode("overwrite").parquet(f"{sink}/batch={batch_id}")

    return closed.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
