"""Functions for SQL: the hashes, an aggregate, and a table function over packed sketches."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sketchpress.operators import kernels
from sketchpress.operators.wire import pack, unpack
from sketchpress.spec import SketchSpec


def register(spark: SparkSession, packed: bytes | None = None, spec: SketchSpec | None = None) -> None:
    """sketch_value(pos): a counter of the sketch that the bytes are; they are sent to each task once. sketch_of(at): the
    sketch of a group's rows, each an array of positions, as it travels: an aggregate. sketch_cells(packed): all counters
    of a sketch that travels, as a table."""
    if packed is not None:
        sent = spark.sparkContext.broadcast(packed)
        held: list = []

        @F.pandas_udf(T.DoubleType())
        def sketch_value(pos: pd.Series) -> pd.Series:
            if not held:
                held.append(unpack(sent.value))
            indicators, reps, lam, _ = held[0]
            return pd.Series(kernels.ask(reps, indicators, lam, [pos.to_numpy()]))

        spark.udf.register("sketch_value", sketch_value)
    if spec is not None:
        width, bits = spec.width, spec.counter_bits

        @F.pandas_udf(T.BinaryType())
        def sketch_of(at: pd.Series) -> bytes:
            counters = np.bincount(np.concatenate([np.zeros(0, dtype=np.int64), *at]), minlength=width)
            return pack(np.zeros(width, dtype=np.int8), counters, 1, 0, bits)

        spark.udf.register("sketch_of", sketch_of)

    class SketchCells:
        def eval(self, packed: bytes):
            indicators, reps, lam, _ = unpack(bytes(packed))
            for pos, ind in enumerate(indicators.tolist()):
                yield pos, ind, pos // lam + 1 + ind, float(reps[pos // lam + ind])

    spark.udtf.register("sketch_cells", F.udtf(SketchCells, returnType="pos int, ind int, cluster_id int, val double"))
