import os
from datetime import datetime

from pyspark.sql import functions as F

from sketchpress.operators import sketches
from sketchpress.plans import flows
from sketchpress.sources import shared, tables
from sketchpress.spec import CompressSpec, SketchSpec
from sketchpress.streaming import periods


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_conservative_days_same_as_batch(spark, tiny):
    spec = SketchSpec("cu", 256)
    events = periods.keyed(tables.table(spark, tiny, "events").withColumn("ts", F.col("ts").cast("timestamp"))).withColumn("day", F.date_trunc("day", "ts"))
    batch = sketches.build_conservative(events, spec, ["day", "device"], order=("ts", "event_id"))
    last = events.agg(F.date_trunc("day", F.max("ts"))).first()[0]
    got = flows.stream_cu_daily(spark, tiny).select("day", "device", "pos", "val")
    assert rows(got) == rows(batch.where(F.col("day") < F.lit(last))) and got.count() > 1000


def test_late_rows_are_dropped_and_days_compressed(spark, tmp_path):
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    day = lambda d, h: datetime(2024, 1, d, h)
    made = lambda ids, ts: spark.createDataFrame([(i, t, i % 3, "view", 1.0, '{"k": 1}') for i, t in zip(ids, ts)], schema)
    for n, batch in enumerate([made([1, 2], [day(1, 5), day(1, 6)]), made([3], [day(3, 5)]), made([7], [day(3, 8)]), made([4, 5], [day(1, 7), day(3, 6)]), made([6], [day(5, 1)])]):
        batch.coalesce(1).write.parquet(f"{tmp_path}/part{n}")
    files = sorted(tmp_path.glob("part*/*.parquet"), key=lambda p: p.parent.name)
    folder = tmp_path / "events"
    folder.mkdir()
    for n, f in enumerate(files):
        f.rename(folder / f"events{n}.parquet")
        os.utime(folder / f"events{n}.parquet", (1_700_000_000 + n, 1_700_000_000 + n))
    events = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(folder))
    spec = SketchSpec("cm", 64)
    got = periods.finished(periods.daily_counters(events, spec))
    total = {str(r.day)[:10]: r.n for r in got.groupBy("day").agg(F.sum("val").alias("n")).collect()}
    assert total == {"2024-01-01": 6, "2024-01-03": 9}  # event 4 came two days late, the day being closed
    out = shared.shared_path(spark, "sent")
    periods.compressed_days(events, spec, CompressSpec("ic", 8, 2), out)
    sent = spark.read.parquet(out)
    assert {str(r.day)[:10] for r in sent.collect()} == set(total) and sent.where("length(packed) = 14 + 4 * 11 + 16").count() == sent.count()
