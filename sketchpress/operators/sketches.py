"""The four sketches as aggregations: rows (by..., pos, val), counters that hold nothing absent.

Adding counters are sums, so equal keys are counted before they are hashed, and Spark adds up partly before it
shuffles: what moves is bounded by the counters touched, not by the stream.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sketchpress.functions.hashing import positions, signs
from sketchpress.spec import SketchSpec


def key_counts(stream: DataFrame, by: list[str] | None = None, key: str = "key", weight: Column | None = None) -> DataFrame:
    """(by..., key, f): the exact count, or sum of weights, of every key."""
    return stream.groupBy(*(by or []), key).agg(F.sum(F.lit(1) if weight is None else weight).cast("long").alias("f"))


def _exploded(rows: DataFrame, spec: SketchSpec, columns: list[str], key: str = "key") -> DataFrame:
    sign = signs(key, spec) if spec.kind == "count" else [F.lit(1)] * spec.d
    cells = [F.struct(F.lit(i).alias("i"), p.alias("pos"), s.cast("long").alias("sign")) for i, (p, s) in enumerate(zip(positions(key, spec), sign))]
    return rows.select(*columns, F.inline(F.array(*cells)))


def build(stream: DataFrame, spec: SketchSpec, by: list[str] | None = None, key: str = "key", weight: Column | None = None, value: str | None = None) -> DataFrame:
    """The sketch of each group of by. weight is added per row; a min-max sketch keeps the least `value` instead."""
    by = by or []
    if spec.kind == "minmax":
        least = stream.groupBy(*by, key).agg(F.min(value or "value").alias("f"))
        return _exploded(least, spec, [*by, "f"], key).groupBy(*by, "pos").agg(F.min("f").cast("long").alias("val"))
    if spec.kind == "cu":
        return build_conservative(stream, spec, by, key)
    rows = _exploded(key_counts(stream, by, key, weight), spec, [*by, "f"], key)
    change = F.col("f") * F.col("sign") if spec.kind == "count" else F.col("f")
    return rows.groupBy(*by, "pos").agg(F.sum(change).cast("long").alias("val"))


def build_conservative(stream: DataFrame, spec: SketchSpec, by: list[str], key: str = "key", order: tuple[str, ...] = ("seq",)) -> DataFrame:
    """Each row in turn raises the least of its counters by one. That depends on order, so a group of by is one task's;
    Spark sorts its rows, and the task holds its counters and a batch of rows at a time."""
    names = [f"p{i}" for i in range(spec.d)]
    one = F.lit(0).alias("one")
    hashed = stream.select(*(by or [one]), *[c for c in order if c not in by], *[p.alias(n) for n, p in zip(names, positions(key, spec))])
    keys = by or ["one"]
    ordered = hashed.repartition(*keys).sortWithinPartitions(*keys, *order).select(*keys, *names)
    schema = ", ".join([f"{c} {hashed.schema[c].dataType.simpleString()}" for c in keys] + ["pos int", "val long"])
    width = spec.width

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, counters = None, []

        def done() -> pa.RecordBatch:
            values = np.array(counters, dtype=np.int64)
            at = np.flatnonzero(values)
            return pa.RecordBatch.from_arrays([*(pa.repeat(k, len(at)) for k in held), pa.array(at.astype(np.int32)), pa.array(values[at])], names=[*keys, "pos", "val"])

        for batch in batches:
            if not batch.num_rows:
                continue
            codes = np.stack([batch.column(c).dictionary_encode().indices.fill_null(-1).to_numpy() for c in keys])
            bounds = np.r_[0, np.flatnonzero((np.diff(codes) != 0).any(axis=0)) + 1, batch.num_rows]
            at = np.stack([batch.column(n).to_numpy() for n in names], axis=1)
            for lo, hi in zip(bounds[:-1], bounds[1:]):
                group = [batch.column(c)[int(lo)] for c in keys]
                if held is None or [g.as_py() for g in group] != [g.as_py() for g in held]:
                    if held is not None:
                        yield done()
                    held, counters = group, [0] * width
                _raise(at[lo:hi].tolist(), counters)
        if held is not None:
            yield done()

    return ordered.mapInArrow(run, schema).select(*by, "pos", "val")


def _raise(rows: list[list[int]], values: list[int]) -> None:
    for places in rows:
        low = min([values[p] for p in places])
        for p in places:
            if values[p] == low:
                values[p] = low + 1


def conservative_update(at: np.ndarray, counters: np.ndarray) -> np.ndarray:
    """Apply the updates of rows of positions, in order, to counters."""
    values = counters.tolist()
    _raise(at.tolist(), values)
    return np.array(values, dtype=np.int64)


def conservative_by_expression(stream: DataFrame, spec: SketchSpec, order: list[str], key: str = "key") -> DataFrame:
    """The same by a fold over the ordered rows in SQL alone; for small widths, since each step copies the counters."""
    rows = F.transform(F.array_sort(F.collect_list(F.struct(*order, F.array(*positions(key, spec)).alias("at")))), lambda r: r["at"])
    zeros = F.array_repeat(F.lit(0).cast("long"), spec.width)

    def step(counters: Column, at: Column) -> Column:
        low = F.array_min(F.transform(at, lambda p: counters[p]))
        return F.transform(counters, lambda v, i: v + F.when(F.array_contains(at, i) & (v == low), 1).otherwise(0))

    folded = stream.groupBy().agg(F.aggregate(rows, zeros, step).alias("counters"))
    return folded.select(F.posexplode("counters").alias("pos", "val")).where("val > 0")


def merge(sketches: list[DataFrame], spec: SketchSpec, by: list[str] | None = None, upper_bound: bool = False) -> DataFrame:
    """The sketch of all streams together. Of cu sketches the sum only bounds it from above, which must be asked for."""
    if spec.kind == "cu" and not upper_bound:
        raise ValueError("the sum of cu sketches is an upper bound only; pass upper_bound=True")
    both = sketches[0]
    for s in sketches[1:]:
        both = both.unionByName(s)
    combine = F.min("val") if spec.kind == "minmax" else F.sum("val").cast("long")
    return both.groupBy(*(by or []), "pos").agg(combine.alias("val"))


def estimate(cells: DataFrame, spec: SketchSpec, by: list[str]) -> DataFrame:
    """(by..., est) from the cells (by..., i, sign, val) of queried keys, by the sketch's own rule.

    Least value for cm and cu, greatest for min-max, median of the signed ones for count (even d: the mean of two).
    """
    grouped = cells.groupBy(*by)
    if spec.kind == "minmax":
        return grouped.agg(F.max("val").alias("est"))
    if spec.kind in ("cm", "cu"):
        return grouped.agg(F.min("val").alias("est"))
    ordered = F.sort_array(F.collect_list((F.col("sign") * F.col("val")).cast("double")))
    low, high = (spec.d - 1) // 2, spec.d // 2
    return grouped.agg(ordered.alias("v")).select(*by, ((F.col("v")[low] + F.col("v")[high]) / 2).alias("est"))


def query(sketch: DataFrame, keys: DataFrame, spec: SketchSpec, by: list[str] | None = None, key: str = "key") -> DataFrame:
    """(keys' columns, est). keys has the columns of by where a key asks one group's sketch only; a counter that the
    sketch lacks counts as 0 (for min-max as nothing)."""
    columns = keys.columns
    cells = _exploded(keys, spec, columns, key).join(sketch, [*(by or []), "pos"], "left")
    if spec.kind != "minmax":
        cells = cells.withColumn("val", F.coalesce("val", F.lit(0)))
    return estimate(cells, spec, columns)


def to_groups(sketch: DataFrame, spec: SketchSpec, lam: int, by: list[str] | None = None) -> DataFrame:
    """(by..., group_id, counters): all groups of lam adjacent counters, from 1; groups past the width are cut short."""
    by = by or []
    spark = sketch.sparkSession
    filled = sketch.groupBy(*by, (F.floor(F.col("pos") / lam) + 1).cast("int").alias("group_id")).agg(F.map_from_entries(F.collect_list(F.struct((F.col("pos") % lam).alias("o"), "val"))).alias("m"))
    every = spark.range(1, -(-spec.width // lam) + 1).select(F.col("id").cast("int").alias("group_id"))
    if by:
        every = every.crossJoin(F.broadcast(sketch.select(*by).distinct()))
    offsets = F.sequence(F.lit(0), F.least(F.lit(lam), spec.width - (F.col("group_id") - 1) * lam) - 1)
    counters = F.transform(offsets, lambda o: F.coalesce(F.col("m")[o], F.lit(0)).cast("long"))
    return every.join(filled, [*by, "group_id"], "left").select(*by, "group_id", counters.alias("counters"))


def from_groups(groups: DataFrame, lam: int, by: list[str] | None = None) -> DataFrame:
    """(by..., pos, val) of every counter, zeros too."""
    return groups.select(*(by or []), "group_id", F.posexplode("counters").alias("o", "val")).select(*(by or []), ((F.col("group_id") - 1) * lam + F.col("o")).cast("int").alias("pos"), "val")


def zero_share(sketch: DataFrame, spec: SketchSpec) -> DataFrame:
    """(zero_share): the part of the counters that hold 0."""
    return sketch.where("val <> 0").agg(F.round(1 - F.count("*") / F.lit(spec.width), 6).alias("zero_share"))
