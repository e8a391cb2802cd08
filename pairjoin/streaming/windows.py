"""Windowed and stateful stream operators; every one is the same function of a batch frame, so batches can check streams."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from pairjoin.plans.scratch import scratch_path
from pairjoin.streaming.fsm import kind_of

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def dedup(events: DataFrame, late: str = "1 day") -> DataFrame:
    """One row per event id within the watermark."""
    if events.isStreaming:
        return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
    return events.dropDuplicates(["event_id"])


def demand(events: DataFrame, kind: str = "tumbling", late: str = "1 day") -> DataFrame:
    """Requests per window: ``tumbling`` days, ``sliding`` two days by one, or ``session`` per user with a day's gap."""
    asked = events.filter(kind_of(F.col("event_type")) == "request")
    if events.isStreaming:
        asked = asked.withWatermark("ts", late)
    if kind == "session":
        return asked.groupBy(F.session_window("ts", "1 day").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("requests")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "requests")
    window = F.window("ts", "1 day") if kind == "tumbling" else F.window("ts", "2 days", "1 day")
    return asked.groupBy(window.alias("w")).agg(F.count(F.lit(1)).alias("requests")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "requests")


def requests_with_slots(events: DataFrame, slots: DataFrame) -> DataFrame:
    """Requests joined to a static table by a slot number derived from the user."""
    asked = events.filter(kind_of(F.col("event_type")) == "request").withColumn("slot_id", F.col("user_id"))
    return asked.join(slots, "slot_id").select("event_id", "user_id", "slot_id", "x", "y")


def request_to_park(requests: DataFrame, parks: DataFrame, within: str = "2 days", late: str = "1 day") -> DataFrame:
    """Pairs of a user's request and park events, the park following within the bound."""
    left = requests.select(F.col("user_id").alias("r_user"), F.col("ts").alias("r_ts"), F.col("event_id").alias("request_id"))
    right = parks.select("user_id", "ts", F.col("event_id").alias("park_id"))
    if requests.isStreaming:
        left, right = left.withWatermark("r_ts", late), right.withWatermark("ts", late)
    bound = (F.col("r_user") == F.col("user_id")) & (F.col("ts") >= F.col("r_ts")) & (F.col("ts") <= F.col("r_ts") + F.expr(f"interval {within}"))
    return left.join(right, bound).select("request_id", "park_id", "user_id")


class RequestMachine(StatefulProcessor):
    """Per car: moving -> requesting -> moving; a request while requesting, or a leave while moving, is illegal and counted."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("car", "waiting int, legal long, illegal long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        waiting, legal, illegal = self.state.get() if self.state.exists() else (0, 0, 0)
        frame = pd.concat(rows).sort_values(["ts", "event_id"])
        for kind in frame["kind"]:
            if (kind == "request") != bool(waiting):
                waiting, legal = 1 - waiting, legal + 1
            else:
                illegal += 1
        self.state.update((waiting, legal, illegal))
        yield pd.DataFrame({"user_id": [key[0]], "waiting": [waiting], "legal": [legal], "illegal": [illegal]})

    def close(self) -> None:
        pass


def car_machine(events: DataFrame) -> DataFrame:
    """``user_id, waiting, legal, illegal`` per update; needs the RocksDB state store on a stream."""
    kept = events.withColumn("kind", kind_of(F.col("event_type"))).filter("kind in ('request', 'left')")
    return kept.groupBy("user_id").transformWithStateInPandas(RequestMachine(), "user_id long, waiting int, legal long, illegal long", "Update", "None")


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there, and return a reader of what it gave.

    Every batch is written to the shared folder under its own number, so that nothing is gathered on the driver and a batch that is tried again
    replaces itself; in ``complete`` mode the last batch is the result.
    """
    spark = stream.sparkSession
    path, done = scratch_path(spark, "stream-out"), set()

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number}")
        done.add(number)

    query = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", scratch_path(spark, "stream-state")).trigger(availableNow=True).start()
    query.awaitTermination()
    if not done:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*[f"{path}/{n}" for n in ([max(done)] if mode == "complete" else sorted(done))])
