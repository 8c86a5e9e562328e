"""Windowed cell statistics over the event stream, a drift detector, and exploration per batch."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..functions.outcomes import accumulate
from ..session import shared_dir, table


def stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a file stream, with a time zone's timestamps for watermarks and the outcome ``o``."""
    schema = table(spark, sf_dir, "events").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet*").parquet(sf_dir)
    return with_outcome(raw)


def in_batches(events: DataFrame, parts: list[Column]) -> DataFrame:
    """The events as a stream of as many micro-batches as conditions, in their order: a file for each, taken one at a time."""
    spark = events.sparkSession
    path = f"{shared_dir(spark)}/streams/{uuid.uuid4().hex}/in"
    for i, part in enumerate(parts):
        events.where(part).coalesce(1).write.parquet(f"{path}/part-{i:06d}")
    return with_outcome(spark.readStream.schema(events.schema).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(path))


def with_outcome(events: DataFrame) -> DataFrame:
    wrong = (F.col("event_type") == "purchase") != (F.col("value") > 35)
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("o", wrong.cast("int"))


def tumbling(events: DataFrame, length: str = "1 day", keys: tuple[str, ...] = ("event_type",)) -> DataFrame:
    return events.withWatermark("ts", "1 hour").groupBy(F.window("ts", length), *keys).agg(*accumulate())


def sliding(events: DataFrame, length: str = "1 day", step: str = "6 hours") -> DataFrame:
    return events.withWatermark("ts", "1 hour").groupBy(F.window("ts", length, step)).agg(*accumulate())


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.withWatermark("ts", "1 hour").groupBy(F.session_window("ts", gap), "user_id").agg(*accumulate())


def deduplicated(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])


class Drift(StatefulProcessor):
    """Keeps each key's sums and tells, batch by batch, how far its rate is from its own past."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.sums = handle.getValueState("sums", "n long, s long")

    def handleInputRows(self, key, rows, timers):
        n = s = 0
        for frame in rows:
            n, s = n + len(frame), s + int(frame["o"].sum())
        past = self.sums.get() if self.sums.exists() else (0, 0)
        drift = s / n - past[1] / past[0] if past[0] and n else None
        self.sums.update((past[0] + n, past[1] + s))
        yield pd.DataFrame({"event_type": [key[0]], "n": [past[0] + n], "errors": [past[1] + s], "drift": [drift]})

    def close(self) -> None:
        pass


def drift(events: DataFrame) -> DataFrame:
    return events.groupBy("event_type").transformWithStateInPandas(Drift(), "event_type string, n long, errors long, drift double", "Update", "None")


def finish(df: DataFrame, mode: str = "complete", each: Callable[[DataFrame, int], DataFrame] | None = None, rocks: bool = False) -> DataFrame:
    """Runs a stream over what there is and returns what it wrote, each batch through ``each`` if given. Batches are checkpointed.
    ``rocks``: with the state store that state variables need, for this stream only."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/streams/{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        (each(batch, number) if each else batch).write.mode("overwrite").parquet(f"{path}/out/batch={number:06d}")

    setting = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(setting, None)
    if rocks:
        spark.conf.set(setting, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        query = df.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
        query.awaitTermination()
    finally:
        if rocks and before is None:
            spark.conf.unset(setting)
        elif rocks:
            spark.conf.set(setting, before)
    if query.exception():
        raise query.exception()
    return spark.read.parquet(f"{path}/out")
