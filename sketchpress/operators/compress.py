"""Compressing sketches in Spark: a kernel for each sketch, or, for one that is too wide for a task, plans over groups."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sketchpress.functions.hashing import start_indicator
from sketchpress.operators import kernels
from sketchpress.operators.sketches import to_groups
from sketchpress.operators.wire import pack as wire_pack
from sketchpress.operators.wire import pack_bits, unpack_bits, unpack_column
from sketchpress.sources.shared import shared_folder
from sketchpress.spec import CompressSpec, SketchSpec, groups_of, representative

#: The most counters that one task compresses, with about 30 bytes each.
IN_TASK = 1 << 26
CLUSTERED = "reps array<double>, indicators binary, w_o int, lam int, mu int, iterations int, comp_error double"


def compress(sketch: DataFrame, spec: SketchSpec, how: CompressSpec, by: list[str] | None = None) -> DataFrame:
    """(by..., reps, indicators, w_o, lam, mu, iterations, comp_error): a row for each sketch, made in one task each.

    A task holds the counters and what the kernel needs beside them, not the rows that they come in; sketches of more
    than IN_TASK counters are for compressed_cells.
    """
    by, how = by or [], how.check(spec)
    if how.method in ("sum_fold", "max_fold"):
        raise ValueError("folds have no clusters; see operators.folds")
    if spec.width > IN_TASK:
        raise ValueError("too many counters for a task: see compressed_cells")
    width, statistic = spec.width, representative(spec.kind)
    keys = by or ["one"]
    rows = sketch.select(*(by or [F.lit(0).alias("one")]), "pos", "val")
    kinds = ", ".join(f"{c} {rows.schema[c].dataType.simpleString()}" for c in keys)

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counters = counters_of(batches, width, statistic)
        if how.method == "dp":
            indicators, reps, error = kernels.optimal(counters, how.lam, how.ignore_zero)
            rounds = 1
        else:
            indicators, reps, found = kernels.iterate(counters, how.lam, how.mu, statistic, how.iters, how.ignore_zero, how.seed, how.init, how.keep_best, traced=False)
            rounds, error = found[-1][0], min(t[2] for t in found) if how.keep_best else found[-1][2]
        columns = [*(pa.array([k.as_py()], k.type) for k in key), pa.array([reps], pa.list_(pa.float64())), pa.array([pack_bits(indicators, how.mu)], pa.binary())]
        columns += [*(pa.array([x], pa.int32()) for x in (width, how.lam, how.mu, rounds)), pa.array([float(error)])]
        yield pa.RecordBatch.from_arrays(columns, names=[*keys, "reps", "indicators", "w_o", "lam", "mu", "iterations", "comp_error"])

    return rows.groupBy(*keys).applyInArrow(run, f"{kinds}, {CLUSTERED}").select(*by, "reps", "indicators", "w_o", "lam", "mu", "iterations", "comp_error")


def packed(clustered: DataFrame, counter_bits: int = 32, floating: bool = False) -> DataFrame:
    """clustered with packed, the bytes that each travels as: see wire.pack."""

    @F.pandas_udf("binary")
    def pack(indicators: pd.Series, reps: pd.Series, w_o: pd.Series, lam: pd.Series, mu: pd.Series) -> pd.Series:
        return pd.Series([wire_pack(unpack_bits(i, n, m), np.asarray(r), x, m, counter_bits, floating) for i, r, n, x, m in zip(indicators, reps, w_o, lam, mu)])

    return clustered.withColumn("packed", pack("indicators", "reps", "w_o", "lam", "mu"))


def counters_of(batches: Iterator[pa.RecordBatch], width: int, statistic: str) -> np.ndarray:
    """The counters of rows (pos, val); those that hold nothing are 0, for min NaN."""
    counters = np.full(width, np.nan) if statistic == "min" else np.zeros(width, dtype=np.int64)
    for batch in batches:
        counters[batch.column("pos").to_numpy()] = batch.column("val").to_numpy()
    return counters


def trace(sketch: DataFrame, spec: SketchSpec, how: CompressSpec) -> DataFrame:
    """(iteration, changed, comp_error) of the iterative method on one sketch."""
    width, statistic = spec.width, representative(spec.kind)

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        counters = np.full(width, np.nan if statistic == "min" else 0.0)
        counters[rows["pos"]] = rows["val"]
        found = kernels.iterate(counters, how.lam, how.mu, statistic, how.iters, how.ignore_zero, how.seed, how.init)[2]
        return pd.DataFrame(found, columns=["iteration", "changed", "comp_error"])

    return sketch.select("pos", "val").groupBy(F.lit("all").alias("one")).applyInPandas(run, "iteration int, changed long, comp_error double")


def long_clusters(clustered: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(by..., pos, group_id, ind, cluster_id, val): every counter with its cluster and what stands for it."""
    cells = clustered.select(*(by or []), "reps", "lam", F.posexplode(unpack_column("indicators", "w_o", "mu")).alias("pos", "ind"))
    group = F.floor(F.col("pos") / F.col("lam")).cast("int") + 1
    cells = cells.withColumn("group_id", group).withColumn("cluster_id", F.col("group_id") + F.col("ind"))
    return cells.select(*(by or []), "pos", "group_id", "ind", "cluster_id", F.element_at("reps", F.col("cluster_id")).alias("val"))


def compressed_cells(sketch: DataFrame, spec: SketchSpec, how: CompressSpec, by: list[str] | None = None, in_task: int = IN_TASK) -> DataFrame:
    """(by..., pos, ind, cluster_id, val) of sketches of any width: by a task each where the counters fit one, else as
    plans over groups. Both give the same."""
    by, how = by or [], how.check(spec)
    if spec.width <= in_task:
        return long_clusters(compress(sketch, spec, how, by), by).select(*by, "pos", "ind", "cluster_id", "val")
    groups = to_groups(sketch, spec, how.lam, by)
    if how.method == "ic":
        return cells_of(*iterate_groups(groups, spec, how, by), how.lam, by).select(*by, "pos", "ind", "cluster_id", "val")
    if by:
        raise ValueError("the optimum in blocks is for one sketch at a time")
    cells = groups.join(optimal_in_blocks(groups, how.lam, ignore_zero=how.ignore_zero), "group_id")
    return cells_of(cells, _represented(cells, "max", []), how.lam).select("pos", "ind", "cluster_id", "val")


def _represented(cells: DataFrame, statistic: str, by: list[str]) -> DataFrame:
    """(by..., cluster_id, rep) of cells (by..., group_id, counters, inds), through one partial value per group and indicator."""
    each = cells.select(*by, "group_id", F.inline(F.arrays_zip(F.col("counters").alias("v"), F.col("inds").alias("ind"))))
    each = each.where("v is not null").withColumn("cluster_id", F.col("group_id") + F.col("ind"))
    grouped = each.groupBy(*by, "cluster_id")
    if statistic == "mean":
        return grouped.agg((F.sum("v") / F.count("v")).alias("rep"))
    return grouped.agg((F.max if statistic == "max" else F.min)("v").cast("double").alias("rep"))


def _assigned(cells: DataFrame, reps: DataFrame, width: int, lam: int, mu: int, statistic: str, by: list[str]) -> DataFrame:
    """cells with inds anew: the nearest of each group's 2^mu clusters, the first of equals; an empty one is 0, for min never."""
    fan = 1 << mu
    seen = reps.select(*by, "rep", "cluster_id", F.explode(F.sequence(F.greatest(F.lit(1), F.col("cluster_id") - (fan - 1)), F.col("cluster_id"))).alias("group_id"))
    seen = seen.where(F.col("group_id") <= groups_of(width, lam))
    near = seen.groupBy(*by, "group_id").agg(F.map_from_entries(F.collect_list(F.struct((F.col("cluster_id") - F.col("group_id")).alias("j"), "rep"))).alias("m"))
    joined = cells.join(near, [*by, "group_id"], "left")
    empty = F.lit(float("inf") if statistic == "min" else 0.0)
    candidates = F.transform(F.sequence(F.lit(0), F.lit(fan - 1)), lambda j: F.coalesce(F.col("m")[j], empty))

    def pick(v: Column) -> Column:
        away = F.transform(candidates, lambda r: F.abs(r - v))
        return (F.array_position(away, F.array_min(away)) - 1).cast("int")

    return joined.select(*by, "group_id", "counters", F.transform("counters", pick).alias("inds"))


def iterate_groups(groups: DataFrame, spec: SketchSpec, how: CompressSpec, by: list[str] | None = None, every: int = 4) -> tuple[DataFrame, DataFrame]:
    """(cells, reps) of the iterative method as joins and aggregations over groups, for sketches of any width.

    A round moves only w_c * 2^mu partial values; lineage is cut by checkpoint() after every so many rounds.
    """
    by, statistic = by or [], representative(spec.kind)
    lam, mu = how.lam, how.mu
    first = (F.col("group_id") - 1) * lam
    inds = F.transform("counters", lambda v, o: start_indicator(first + o, mu, how.seed))
    if how.ignore_zero:
        groups = groups.withColumn("counters", F.transform("counters", lambda v: F.when(v != 0, v)))
    cells = groups.select(*by, "group_id", "counters", inds.alias("inds"))
    reps = _represented(cells, statistic, by)
    for t in range(1, how.iters + 1):
        cells = _assigned(cells, reps, spec.width, lam, mu, statistic, by)
        if t % every == 0:
            shared_folder(cells.sparkSession)
            cells = cells.checkpoint()
        reps = _represented(cells, statistic, by)
    return cells, reps


def cells_of(cells: DataFrame, reps: DataFrame, lam: int, by: list[str] | None = None) -> DataFrame:
    """(by..., pos, ind, cluster_id, counter, val) of cells and reps."""
    by = by or []
    each = cells.select(*by, "group_id", F.posexplode(F.arrays_zip(F.col("counters").alias("v"), F.col("inds").alias("ind"))).alias("o", "c"))
    each = each.select(*by, ((F.col("group_id") - 1) * lam + F.col("o")).cast("int").alias("pos"), F.col("c.ind").alias("ind"), (F.col("group_id") + F.col("c.ind")).alias("cluster_id"), F.col("c.v").alias("counter"))
    return each.join(reps.withColumnRenamed("rep", "val"), [*by, "cluster_id"], "left").select(*by, "pos", "ind", "cluster_id", "counter", F.coalesce("val", F.lit(0.0)).alias("val"))


def optimal_in_blocks(groups: DataFrame, lam: int, per_block: int = 4096, ignore_zero: bool = False) -> DataFrame:
    """(group_id, inds) of the optimal assignment of one sketch that is wider than a task: C tasks of per_block groups.

    Each block gives its least price between any first and last state, (2 lam + 2)^2 numbers; one task joins these, which
    is all that must come together; and each block is then solved between the states found for its ends.
    """
    states = 2 * (lam + 1)
    rows = groups.withColumn("block", F.floor((F.col("group_id") - 1) / per_block).cast("int"))

    def arrays(pdf: pd.DataFrame) -> kernels.Parts:
        pdf.sort_values("group_id", inplace=True)
        counters = np.zeros((len(pdf), lam), dtype=np.int64)
        there = np.zeros((len(pdf), lam), dtype=bool)
        for i, c in enumerate(pdf["counters"]):
            counters[i, : len(c)], there[i, : len(c)] = c, True
        return kernels.Parts(counters, there & (counters != 0) if ignore_zero else there)

    def prices(pdf: pd.DataFrame) -> pd.DataFrame:
        parts, block = arrays(pdf), pdf["block"].iloc[0]
        inner = kernels.block_prices(parts, np.array([0]), len(pdf))[0]
        edge = np.concatenate([parts.left_max[0], parts.left_n[0], parts.right_max[-1], parts.right_n[-1]])
        return pd.DataFrame({"block": [block], "inner": [inner.reshape(-1)], "edge": [edge]})

    def borders(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("block")
        inner = np.stack(pdf["inner"].to_numpy()).reshape(-1, states, states)
        left_max, left_n, right_max, right_n = np.stack(pdf["edge"].to_numpy()).reshape(-1, 4, states).transpose(1, 0, 2)
        between = np.maximum(right_max[:-1, :, None], left_max[1:, None]) * (right_n[:-1, :, None] + left_n[1:, None])
        ends = kernels.border_states(inner, between, left_max[0] * left_n[0], right_max[-1] * right_n[-1])
        return pd.DataFrame({"block": pdf["block"].to_numpy(), "first": ends[:, 0], "last": ends[:, 1]})

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        parts = arrays(pdf)
        start = np.where(np.arange(states) == pdf["first"].iloc[0], 0, kernels._NEVER)[None]
        _, back = kernels._chain(parts, np.array([0]), len(pdf), start)
        inds = parts.indicators(kernels._trace(back, np.array([pdf["last"].iloc[0]]))[:, 0])
        inds = [x[: len(c)] if not ignore_zero else np.where(np.asarray(c) == 0, 0, x[: len(c)]) for x, c in zip(inds, pdf["counters"])]
        return pd.DataFrame({"group_id": pdf["group_id"].to_numpy(), "inds": inds})

    inner = rows.groupBy("block").applyInPandas(prices, "block int, inner array<long>, edge array<long>")
    ends = inner.groupBy(F.lit("all").alias("one")).applyInPandas(borders, "block int, first int, last int")
    return rows.join(ends, "block").groupBy("block").applyInPandas(solve, "group_id int, inds array<int>")
