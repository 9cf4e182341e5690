"""A sketch per device and day of a stream of events, closed by the watermark and compressed when closed."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from sketchpress.functions.hashing import positions
from sketchpress.functions.keys import device_of, key_of
from sketchpress.operators.compress import compress, packed
from sketchpress.operators.sketches import conservative_update
from sketchpress.sources.shared import shared_path
from sketchpress.sources.tables import write_clustered
from sketchpress.spec import CompressSpec, SketchSpec

LATE = "1 hour"


def keyed(events: DataFrame, devices: int = 8) -> DataFrame:
    """Events with their key and device, rows up to LATE behind the latest being waited for."""
    rows = events.withColumn("key", key_of("user_id", "event_type", F.get_json_object("props", "$.k")))
    return rows.withColumn("device", device_of("key", devices)).withWatermark("ts", LATE)


def daily_counters(events: DataFrame, spec: SketchSpec) -> DataFrame:
    """(day, device, pos, val) of a cm sketch; streaming, days come out once they are closed."""
    cells = keyed(events).select("ts", "device", F.explode(F.array(*positions("key", spec))).alias("pos"))
    sums = cells.groupBy(F.window("ts", "1 day").alias("w"), "device", "pos").agg(F.count("*").alias("val"))
    return sums.select(F.col("w.start").alias("day"), "device", "pos", "val")


def finished(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that a stream over the files there now puts out, read back from the shared folder."""
    out, log = shared_path(stream.sparkSession, "stream"), shared_path(stream.sparkSession, "stream-log")
    query = stream.writeStream.format("parquet").outputMode(mode).option("path", out).option("checkpointLocation", log).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(out)


def compressed_days(events: DataFrame, spec: SketchSpec, how: CompressSpec, out: str) -> None:
    """Run the stream; each batch's closed days are compressed and written under out, in a folder for each batch, day and
    device, so that a question reads what it asks alone. A batch that runs again writes the same folders again."""

    def send(closed: DataFrame, batch: int) -> None:
        made = packed(compress(closed, spec, how, ["day", "device"]).withColumn("day", F.to_date("day")))
        write_clustered(made.select("day", "device", "packed", "iterations", "comp_error"), f"{out}/batch={batch}", ["day", "device"])

    log = shared_path(events.sparkSession, "stream-log")
    daily_counters(events, spec).writeStream.outputMode("append").foreachBatch(send).option("checkpointLocation", log).trigger(availableNow=True).start().awaitTermination()


def daily_conservative(events: DataFrame, spec: SketchSpec) -> DataFrame:
    """(day, device, pos, val) of a cu sketch, whose counters are the state of a day and device; rows of a batch count
    in the order of ts and event_id, and rows of a closed day no more.
    Days are those of UTC, which the session's time zone must be."""
    rows = keyed(events).select("ts", "event_id", "device", F.to_date("ts").alias("date"), F.array(*positions("key", spec)).alias("at"))
    width = spec.width

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        date, device = key
        start = pd.Timestamp(date)
        if state.hasTimedOut:
            counters = np.array(state.get[0])
            state.remove()
            at = np.flatnonzero(counters)
            yield pd.DataFrame({"day": [start] * len(at), "device": device, "pos": at.astype(np.int32), "val": counters[at]})
            return
        end = int((start + pd.Timedelta(days=1)).timestamp() * 1000)
        if end <= state.getCurrentWatermarkMs():
            return
        counters = np.array(state.get[0]) if state.exists else np.zeros(width, dtype=np.int64)
        new = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        counters = conservative_update(np.stack(new["at"].to_numpy()), counters)
        state.update((counters.tolist(),))
        state.setTimeoutTimestamp(end)

    return rows.groupBy("date", "device").applyInPandasWithState(update, "day timestamp, device int, pos int, val long", "counters array<long>", "append", GroupStateTimeout.EventTimeTimeout)


def late_rows(batches: list[DataFrame]) -> DataFrame:
    """(day, device, sent, counted, late): rows of batches of events that arrive one after another, those that count in
    their day's sketch, and those that came when the day was closed, for days that all batches close. Rows are late by the
    watermark of the batches before the last one but themselves: the engine closes days a batch after it has seen the
    rows that do so."""
    spark = batches[0].sparkSession
    folder, columns = shared_path(spark, "batches"), ["event_id", "ts", "user_id", "event_type", "props"]
    for n, batch in enumerate(batches):
        batch.select(*columns).coalesce(1).write.parquet(f"{folder}/batch={n}")
    both = spark.read.parquet(folder)
    stream = spark.readStream.schema(batches[0].select(*columns).schema).option("maxFilesPerTrigger", 1).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").parquet(folder)
    per_day = keyed(stream).groupBy(F.window("ts", "1 day").alias("w"), "device").agg(F.count("*").alias("counted"))
    counted = finished(per_day.select(F.col("w.start").alias("day"), "device", "counted"))
    end = both.agg(F.max("ts")).first()[0]
    sent = keyed(both).groupBy(F.date_trunc("day", "ts").alias("day"), "device").agg(F.count("*").alias("sent"))
    closed = sent.where(F.col("day") + F.expr("interval 1 day") <= F.lit(end) - F.expr(f"interval {LATE}"))
    return closed.join(counted, ["day", "device"], "left").select("day", "device", "sent", F.coalesce("counted", F.lit(0)).alias("counted"), (F.col("sent") - F.coalesce("counted", F.lit(0))).alias("late"))
