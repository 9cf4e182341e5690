"""Earlier ways to a smaller sketch: one counter for each group, or a small sketch from the start."""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sketchpress.functions.hashing import signs, words
from sketchpress.operators.evaluate import sketches_of
from sketchpress.operators.sketches import key_counts
from sketchpress.spec import SketchSpec, groups_of


def _slot(spec: SketchSpec, lam: int, strided: bool) -> Column:
    return (F.col("pos") % groups_of(spec.width, lam) if strided else F.floor(F.col("pos") / lam)).cast("int")


def fold(sketch: DataFrame, spec: SketchSpec, lam: int, how: str = "sum", by: list[str] | None = None, strided: bool = False) -> DataFrame:
    """(by..., slot, val): sum, max or min of lam counters; adjacent ones, or strided: those equal modulo the small width."""
    allowed = {"cm": ("sum", "max"), "cu": ("sum", "max"), "count": ("sum",), "minmax": ("min",)}[spec.kind]
    if how not in allowed:
        raise ValueError(f"a {spec.kind} sketch folds by {' or '.join(allowed)}")
    combine = {"sum": F.sum, "max": F.max, "min": F.min}[how]("val").cast("long")
    return sketch.groupBy(*(by or []), _slot(spec, lam, strided).alias("slot")).agg(combine.alias("val"))


def unfold(folded: DataFrame, spec: SketchSpec, lam: int, by: list[str] | None = None, strided: bool = False) -> DataFrame:
    """(by..., pos, val): every counter with its slot's value."""
    every = folded.sparkSession.range(spec.width).select(F.col("id").cast("int").alias("pos")).withColumn("slot", _slot(spec, lam, strided))
    return every.join(folded, "slot").select(*(by or []), "pos", "val")


def ladder(stream: DataFrame, spec: SketchSpec, steps: int = 4) -> DataFrame:
    """(width, pos, val): sketches of width, width/2, ... of the same stream, by one pass over its counted keys."""
    hashes = [w.alias(f"w{i}") for i, w in enumerate(words("key", spec))] + [s.alias(f"s{i}") for i, s in enumerate(signs("key", spec))]
    return sketches_of(key_counts(stream).select("f", *hashes), spec.kind, [spec.width >> k for k in range(steps)], spec.d, [])


def size_ladder(stream: DataFrame, spec: SketchSpec, budget_bytes: int, steps: int = 4) -> DataFrame:
    """(width, bytes, in_use, total, fits, chosen, ladder_bytes) of the sketches of the ladder: counters in use and their
    sum, whether the budget has room, the largest of those, and the bytes of all, which a device must hold and update."""
    rungs = [spec.width >> k for k in range(steps)]
    each = [(w, w * spec.counter_bits // 8) for w in rungs]
    best, whole = max((w for w, n in each if n <= budget_bytes), default=None), sum(n for _, n in each)
    if best is None:
        raise ValueError("no step of the ladder fits the budget")
    named = stream.sparkSession.createDataFrame([(w, n, n <= budget_bytes, w == best, whole) for w, n in each], "width long, bytes long, fits boolean, chosen boolean, ladder_bytes long")
    filled = ladder(stream, spec, steps).groupBy("width").agg(F.count("*").alias("in_use"), F.sum("val").cast("long").alias("total"))
    return filled.join(F.broadcast(named), "width").select("width", "bytes", "in_use", "total", "fits", "chosen", "ladder_bytes")


def lossless_bytes(sketch: DataFrame, spec: SketchSpec) -> DataFrame:
    """(n_bytes) of the counters, deflated; such a sketch can't be asked without inflating it."""
    width = spec.width

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        counters = np.zeros(width, dtype="<i4")
        counters[rows["pos"]] = rows["val"]
        return pd.DataFrame({"n_bytes": [len(zlib.compress(counters.tobytes()))]})

    return sketch.select("pos", "val").groupBy(F.lit("all").alias("one")).applyInPandas(run, "n_bytes long")
