"""Asking compressed sketches without inflating them, and sketches of many devices."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchpress.functions.hashing import positions, signs
from sketchpress.operators import kernels, sketches
from sketchpress.operators.compress import long_clusters
from sketchpress.operators.wire import unpack_bits
from sketchpress.sources.shared import kept
from sketchpress.spec import SketchSpec

#: Compressed sketches of up to this many bytes in all are sent to every task; larger ones are joined by counter.
MAX_SENT_BYTES = 256 << 20


def direct(clusters: DataFrame, keys: DataFrame, spec: SketchSpec, by: list[str] | None = None, key: str = "key") -> DataFrame:
    """(keys' columns, est): positions to indicators to clusters to representatives, as joins. clusters: see long_clusters."""
    return sketches.query(clusters.select(*(by or []), "pos", "val"), keys, spec, by, key)


def direct_sent(clustered: DataFrame, keys: DataFrame, spec: SketchSpec, key: str = "key", by: str | None = None, max_bytes: int = MAX_SENT_BYTES) -> DataFrame:
    """The same with the packed sketches in every task; only the hashes of a key leave the JVM. None is too large: beyond
    max_bytes the sketches are joined."""
    clustered = kept(clustered)  # read twice, computed once
    size = clustered.agg(F.sum(F.length("indicators") + 8 * F.size("reps"))).first()[0] or 0
    if size > max_bytes:
        return direct(long_clusters(clustered, [by] if by else []), keys, spec, [by] if by else [], key)
    held = {}
    for r in clustered.collect():
        held[r[by] if by else 0] = (np.array(r.reps), unpack_bits(bytes(r.indicators), r.w_o, r.mu), r.lam)
    shared = clustered.sparkSession.sparkContext.broadcast(held)
    kind, d = spec.kind, spec.d
    names = [f"_p{i}" for i in range(d)] + [f"_s{i}" for i in range(d)]
    sign = signs(key, spec) if kind == "count" else [F.lit(1)] * d
    hashed = keys.withColumns(dict(zip(names, [*positions(key, spec), *sign])))

    def answer(which: np.ndarray, cells: np.ndarray, sign: np.ndarray) -> np.ndarray:
        out = np.zeros(len(which))
        for one in np.unique(which):
            here = which == one
            reps, indicators, lam = shared.value.get(one, (np.zeros(1), np.zeros(0, np.int8), 1))
            if not len(indicators):
                continue
            out[here] = kernels.ask(reps, indicators, lam, cells[here].T, kind, sign[here].T)
        return out

    @F.pandas_udf("double")
    def ask(which: pd.Series, *columns: pd.Series) -> pd.Series:
        both = np.stack([c.to_numpy() for c in columns], axis=1)
        return pd.Series(answer(which.to_numpy(), both[:, :d], both[:, d:]))

    return hashed.withColumn("est", ask(F.col(by) if by else F.lit(0), *[F.col(n) for n in names])).drop(*names)


def exact_key_over_devices(sketch: DataFrame, keys: DataFrame, spec: SketchSpec) -> DataFrame:
    """keys with their device ask that device's sketch alone."""
    return sketches.query(sketch, keys, spec, ["device"])


def partial_key_over_devices(sketch: DataFrame, keys: DataFrame, spec: SketchSpec) -> DataFrame:
    """Keys that may be anywhere ask every device's sketch; the answers add up."""
    devices = sketch.select("device").distinct()
    columns = keys.columns
    asked = sketches.query(sketch, keys.crossJoin(F.broadcast(devices)), spec, ["device"])
    return asked.groupBy(*columns).agg(F.sum("est").alias("est"))


def heavy_hitters(answers: DataFrame, k: int) -> DataFrame:
    """The k keys of the greatest estimates; ties in the order of keys."""
    return answers.orderBy(F.desc("est"), "key").limit(k)
