"""Conservative sketches of the whole events table, beside an update of plain lists."""

import hashlib
import json

from sketchpress.functions.keys import assign_device
from sketchpress.operators import sketches
from sketchpress.plans import core
from sketchpress.sources import streams
from sketchpress.spec import SketchSpec


def places(key, width, d):
    digest = hashlib.md5(key.encode()).hexdigest()
    return [int(digest[8 * i : 8 * i + 8], 16) % width for i in range(d)]


def keys_of(spark, folder):
    for r in sorted(spark.read.parquet(f"{folder}/events.parquet").collect(), key=lambda r: (r.ts, r.event_id)):
        yield chr(31).join([str(r.user_id), r.event_type, str(json.loads(r.props)["k"])])


def counted(keys, width, d):
    counters, counts = [0] * width, {}
    for key in keys:
        counts[key] = counts.get(key, 0) + 1
        at = places(key, width, d)
        low = min(counters[p] for p in at)
        for p in set(at):
            counters[p] = max(counters[p], low + 1)
    return counters, counts


def test_build_and_answers_of_all_events(spark, small):
    built = core.QUERIES["cu_whole_stream"](spark, small).collect()
    counters, _ = counted(keys_of(spark, small), 64, 2)
    assert {r.pos: r.val for r in built} == {p: v for p, v in enumerate(counters) if v}


def test_build_and_answers_by_device(spark, tiny):
    by_device = {}
    for key in keys_of(spark, tiny):
        by_device.setdefault(int(hashlib.md5(f"d\x1f{key}".encode()).hexdigest()[:8], 16) % 8, []).append(key)
    built, asked = (core.QUERIES[n](spark, tiny).collect() for n in ("cu_build", "cu_query"))
    for device, keys in by_device.items():
        counters, counts = counted(keys, core.CU.width, core.CU.d)
        assert {r.pos: r.val for r in built if r.device == device} == {p: v for p, v in enumerate(counters) if v}
        assert {r.key: (r.f, r.est) for r in asked if r.device == device} == {k: (n, min(counters[p] for p in places(k, core.CU.width, core.CU.d))) for k, n in counts.items()}


def test_no_rows_and_null_groups(spark, tiny):
    events = assign_device(streams.event_keys(spark, tiny)).withColumn("device", sketches.F.when(sketches.F.col("device") > 2, sketches.F.col("device")))
    spec = SketchSpec("cu", 64)
    assert sketches.build_conservative(events.limit(0), spec, ["device"], order=("ts", "event_id")).count() == 0
    devices = {r.device for r in sketches.build_conservative(events, spec, ["device"], order=("ts", "event_id")).collect()}
    assert devices == {None, 3, 4, 5, 6, 7}
