"""Structured Streaming form: requests arrive as a stream, the popular index is a table, answers leave as they are found.

Event times need a zone: `timestamp_ntz` columns are cast first. State is bounded by watermarks.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle


def timed(requests: DataFrame, late: str = "1 hour") -> DataFrame:
    return requests.withColumn("asked_at", F.col("asked_at").cast("timestamp")).withWatermark("asked_at", late)


def detect(requests: DataFrame, index: DataFrame) -> DataFrame:
    """Stream-static join: each request leaves with is_dup in the micro-batch in which it came."""
    entries = index.select("fp").distinct().withColumn("_hit", F.lit(True))
    return requests.join(entries, "fp", "left").withColumn("is_dup", F.coalesce("_hit", F.lit(False))).drop("_hit")


def collapse(requests: DataFrame) -> DataFrame:
    """Repeated requests of a VM for the same content within the watermark are asked once."""
    return requests.dropDuplicatesWithinWatermark(["vm_id", "fp"])


def daily(answers: DataFrame) -> DataFrame:
    """Duplicates and unique chunks by backup day."""
    return answers.groupBy(F.window("asked_at", "1 day").alias("day")).agg(F.count("*").alias("requests"), F.count_if("is_dup").alias("duplicates"))


def load_by_hour(requests: DataFrame) -> DataFrame:
    return requests.groupBy(F.window("asked_at", "6 hours", "1 hour").alias("span")).agg(F.count("*").alias("requests"))


def bursts(requests: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return requests.groupBy("vm_id", F.session_window("asked_at", gap).alias("burst")).agg(F.count("*").alias("requests"))


def answered_in_time(requests: DataFrame, responses: DataFrame, deadline: str = "1 minute") -> DataFrame:
    """Stream-stream interval join, outer: a request without a response by the deadline leaves with a null answer."""
    r = responses.withColumn("answered_at", F.col("answered_at").cast("timestamp")).withWatermark("answered_at", "1 hour").select(F.col("request_id").alias("_id"), "answered_at", "is_dup")
    inside = (F.col("event_id") == F.col("_id")) & (F.col("answered_at") >= F.col("asked_at")) & (F.col("answered_at") <= F.col("asked_at") + F.expr(f"INTERVAL {deadline}"))
    return requests.join(r, inside, "leftOuter").drop("_id")


class Progress(StatefulProcessor):
    """Per VM: requests asked and answered so far; leaves a row in each batch that touches the VM."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.total = handle.getValueState("total", "asked long, answered long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        asked, answered = self.total.get() if self.total.exists() else (0, 0)
        for batch in rows:
            asked, answered = asked + len(batch), answered + int(batch["delay_s"].notna().sum())
        self.total.update((asked, answered))
        yield pd.DataFrame({"vm_id": [key[0]], "asked": [asked], "answered": [answered]})

    def close(self) -> None:
        pass


def progress(requests: DataFrame) -> DataFrame:
    return requests.groupBy("vm_id").transformWithStateInPandas(Progress(), outputStructType="vm_id long, asked long, answered long", outputMode="Update", timeMode="None")


class Deadlines(StatefulProcessor):
    """Per VM: what is answered in time leaves at once; the rest is kept with a timer, and leaves as not duplicate when event time passes its deadline."""

    def __init__(self, deadline_s: int):
        self.deadline_ms = deadline_s * 1000

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.pending = handle.getMapState("pending", "event_id long", "due long")

    def _rows(self, key, ids: list, status: str) -> pd.DataFrame:
        return pd.DataFrame({"vm_id": pd.Series([key[0]] * len(ids), dtype="int64"), "event_id": pd.Series(ids, dtype="int64"), "status": pd.Series([status] * len(ids), dtype="str")})

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        for batch in rows:
            late = batch["delay_s"].isna() | (batch["delay_s"] * 1000 > self.deadline_ms)
            for number, asked in zip(batch.loc[late, "event_id"], batch.loc[late, "asked_at"], strict=True):
                due = int(pd.Timestamp(asked).timestamp() * 1000) + self.deadline_ms
                self.pending.updateValue((int(number),), (due,))
                self.handle.registerTimer(due)
            yield self._rows(key, batch.loc[~late, "event_id"].tolist(), "answered")

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        now = expiredTimerInfo.getExpiryTimeInMs()
        over = [number for (number,), (due,) in self.pending.iterator() if due <= now]
        for number in over:
            self.pending.removeKey((number,))
        yield self._rows(key, over, "assumed_unique")

    def close(self) -> None:
        pass


def deadlines(requests: DataFrame, deadline_s: int) -> DataFrame:
    """vm_id, event_id, status (answered, assumed_unique) of requests (vm_id, event_id, asked_at with a watermark, delay_s). State is what is unanswered and not yet due."""
    return requests.groupBy("vm_id").transformWithStateInPandas(Deadlines(deadline_s), outputStructType="vm_id long, event_id long, status string", outputMode="Append", timeMode="EventTime")


def run_to_end(stream: DataFrame, path: str, checkpoint: str, mode: str = "append") -> None:
    """All data that is there, then stop; a restart with the same checkpoint goes on where this ended."""
    stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start().awaitTermination()


def upsert_each(stream: DataFrame, write, checkpoint: str) -> None:
    """foreachBatch: write(batch, number) may refresh the index between batches."""
    stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
