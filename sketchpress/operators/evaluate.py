"""How well compressed sketches answer: many methods, ratios and widths over one stream, in one pass over its keys.

The keys are counted once. Sketches of all widths come from one aggregation of the counts; each is compressed, by every
method that is tried on it, in a task of its own. What is sent is small, and goes to every task that holds keys: these
ask each sketch directly and add up their errors, so nothing that grows with the stream meets in one place. Sketches too
large to be sent are joined with the keys instead.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchpress.functions.hashing import signs, words
from sketchpress.operators import kernels, sketches, wire
from sketchpress.operators.compress import counters_of
from sketchpress.operators.queries import MAX_SENT_BYTES
from sketchpress.sources.shared import kept
from sketchpress.spec import CompressSpec, SketchSpec, representative


@dataclass(frozen=True)
class Try:
    """A method on a sketch of so many counters. none: as it is (a small width: a small sketch from the start). held says
    what a sweep keeps the same."""

    method: str
    width: int
    lam: int = 1
    mu: int = 0
    iters: int = 10
    ignore_zero: bool = False
    held: str = "original"

    def bytes(self, counter_bits: int = 32) -> int:
        spec = SketchSpec("cm", self.width, counter_bits=counter_bits)
        if self.method == "none":
            return wire.original_bits(spec) // 8
        return -(-wire.compressed_bits(spec, CompressSpec(self.method, self.lam, self.mu)) // 8)

    def packed(self, counters: np.ndarray, statistic: str) -> tuple[np.ndarray, np.ndarray | None, int]:
        """(representatives, indicators, rounds) of a sketch; without indicators for none and folds."""
        if self.method == "none":
            return counters.astype(np.float64), None, 0
        if self.method in ("sum_fold", "max_fold"):
            groups, _ = kernels.grouped(counters, self.lam)
            return (groups.sum(axis=1) if self.method == "sum_fold" else groups.max(axis=1)).astype(np.float64), None, 0
        if self.method == "dp":
            indicators, reps, _ = kernels.optimal(counters, self.lam, self.ignore_zero)
            return reps, indicators, 1
        indicators, reps, trace = kernels.iterate(counters, self.lam, self.mu, statistic, self.iters, self.ignore_zero, traced=False)
        return reps, indicators, trace[-1][0]


RESULT = "held string, method string, lam int, mu int, width long, bytes long, iterations int, n long, are double, aae double, comp_error double, mean_comp_error double, under long, over long"


def sketches_of(keys: DataFrame, kind: str, widths: list[int], d: int, by: list[str]) -> DataFrame:
    """(by..., width, pos, val) of counted keys with their hash words."""
    cells = [F.struct(F.lit(w).cast("long").alias("width"), (F.col(f"w{i}") % w).cast("int").alias("pos"), (F.col(f"s{i}") if kind == "count" else F.lit(1)).cast("long").alias("sign")) for w in widths for i in range(d)]
    each = keys.select(*by, "f", F.inline(F.array(*cells)))
    return each.groupBy(*by, "width", "pos").agg(F.sum(F.col("f") * F.col("sign")).cast("long").alias("val"))


def evaluate(stream: DataFrame, kind: str, tries: list[Try], by: list[str] | None = None, asked: DataFrame | None = None, over: str | None = None, d: int = 3, seed: int = 0, order: tuple[str, ...] = (), max_bytes: int = MAX_SENT_BYTES) -> DataFrame:
    """(by..., RESULT): errors of each try over the distinct keys.

    stream: (by..., key), for cu with the columns of order. With by, keys ask their own group's sketch. over: the column
    of a group (a device) whose sketches all are asked, the answers of each key adding up. asked: other keys than those
    of the stream, as (by..., key, f). Errors are relative to f, or 1 for keys never put in.
    """
    by, groups = by or [], [over] if over else by or []
    spec = SketchSpec(kind, 1, d, seed)
    hashes = [w.alias(f"w{i}") for i, w in enumerate(words("key", spec))] + ([s.alias(f"s{i}") for i, s in enumerate(signs("key", spec))] if kind == "count" else [])
    counted = kept(sketches.key_counts(stream, groups).select(*groups, "f", "key", *hashes))
    widths = sorted({t.width for t in tries})
    if kind == "cu":
        built = [sketches.build_conservative(stream, SketchSpec("cu", w, d, seed), groups, order=order).withColumn("width", F.lit(w).cast("long")) for w in widths]
        sketch = built[0]
        for b in built[1:]:
            sketch = sketch.unionByName(b)
    else:
        sketch = sketches_of(counted, kind, widths, d, groups)
    packed = kept(_packed(sketch, kind, tries, groups))
    if asked is not None:
        keys = asked.select(*by, "f", "key", *hashes)
    elif over:
        keys = counted.groupBy("key").agg(F.sum("f").cast("long").alias("f"), *[F.first(f"w{i}").alias(f"w{i}") for i in range(d)], *([F.first(f"s{i}").alias(f"s{i}") for i in range(d)] if kind == "count" else []))
    else:
        keys = counted
    size = packed.agg(F.sum(F.length("indicators") + 8 * F.size("reps"))).first()[0] or 0
    ask = _ask_sent if size <= max_bytes else _ask_joined
    sums = ask(keys, packed, kind, tries, groups, bool(over), d).groupBy(*by, "try").agg(*[F.sum(c).alias(c) for c in ("relative", "absolute", "n", "under", "over")])
    made = packed.groupBy(*by, "try").agg(F.sum("comp_error").alias("comp_error"), F.sum(F.col("width")).alias("counters"), F.max("iterations").alias("iterations"))
    named = stream.sparkSession.createDataFrame([(i, t.held, t.method, t.lam, t.mu, t.width, t.bytes()) for i, t in enumerate(tries)], "try int, held string, method string, lam int, mu int, width long, bytes long")
    rows = sums.join(made, [*by, "try"]).join(F.broadcast(named), "try")
    mean = lambda c: F.round(F.col(c) / F.greatest(F.col("n"), F.lit(1)), 6).alias({"relative": "are", "absolute": "aae"}[c])
    return rows.select(*by, "held", "method", "lam", "mu", "width", "bytes", "iterations", "n", mean("relative"), mean("absolute"), F.round("comp_error", 6).alias("comp_error"), F.round(F.col("comp_error") / F.col("counters"), 6).alias("mean_comp_error"), "under", "over")


def _packed(sketch: DataFrame, kind: str, tries: list[Try], by: list[str]) -> DataFrame:
    """(by..., width, try, reps, indicators, iterations, comp_error): what each try makes of each sketch."""
    kinds = "".join(f"{c} {sketch.schema[c].dataType.simpleString()}, " for c in by)
    statistic = representative(kind)
    names = [*by, "width", "try", "reps", "indicators", "iterations", "comp_error"]

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        width = key[-1].as_py()
        counters = counters_of(batches, width, statistic)
        for i, t in enumerate(tries):
            if t.width != width:
                continue
            reps, indicators, rounds = t.packed(counters, statistic)
            value = kernels.expand(np.zeros(width, np.int8) if indicators is None else indicators, reps, t.lam)
            bits = b"" if indicators is None else wire.pack_bits(indicators, t.mu)
            columns = [*(pa.array([k.as_py()], k.type) for k in key), pa.array([i], pa.int32()), pa.array([reps], pa.list_(pa.float64())), pa.array([bits], pa.binary())]
            yield pa.RecordBatch.from_arrays([*columns, pa.array([rounds], pa.int32()), pa.array([float(np.nansum(np.abs(value - counters)))])], names=names)

    return sketch.select(*by, "width", "pos", "val").groupBy(*by, "width").applyInArrow(run, f"{kinds}width long, try int, reps array<double>, indicators binary, iterations int, comp_error double")


_PARTIAL = "try int, relative double, absolute double, n long, under long, over long"


def _ask_sent(keys: DataFrame, packed: DataFrame, kind: str, tries: list[Try], by: list[str], adding: bool, d: int) -> DataFrame:
    """(by..., _PARTIAL) of each task's keys, asking sketches that were sent along."""
    held: dict[tuple, dict[int, tuple]] = {}
    for r in packed.collect():
        held.setdefault(tuple(r[c] for c in by), {})[r["try"]] = (np.array(r.reps), bytes(r.indicators))
    sent = keys.sparkSession.sparkContext.broadcast(held)
    own = [] if adding else by
    kinds = "".join(f"{c} {keys.schema[c].dataType.simpleString()}, " for c in own)
    fields = {c: pa.int32() for c in own if keys.schema[c].dataType.simpleString() == "int"}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ready = {g: {i: (reps, wire.unpack_bits(bits, tries[i].width, tries[i].mu) if bits else None) for i, (reps, bits) in made.items()} for g, made in sent.value.items()}
        sums: dict[tuple, np.ndarray] = {}
        for batch in batches:
            f = batch.column("f").to_numpy()
            hashes = [batch.column(f"w{i}").to_numpy() for i in range(d)]
            sign = [batch.column(f"s{i}").to_numpy() for i in range(d)] if kind == "count" else None
            group = [*zip(*(batch.column(c).to_pylist() for c in own))] if own else [()] * len(f)
            codes: dict[tuple, int] = {}
            which = np.array([codes.setdefault(g, len(codes)) for g in group], dtype=np.int64)
            for g, code in codes.items():
                some = which == code
                at = {w: [h[some] % w for h in hashes] for w in {t.width for t in tries}}
                signs_ = sign and [s[some] for s in sign]
                truth = f[some]
                for i, t in enumerate(tries):
                    answer = np.zeros(len(truth))
                    for made in ready.values() if adding else [ready.get(g, {})]:
                        if i in made:
                            answer += kernels.ask(*made[i], t.lam, at[t.width], kind, signs_)
                    away = np.abs(answer - truth)
                    sums.setdefault((g, i), np.zeros(5))
                    sums[g, i] += ((away / np.maximum(truth, 1)).sum(), away.sum(), len(truth), (answer < truth).sum(), (answer > truth).sum())
        if sums:
            rows = [(*g, i, *v[:2], *map(int, v[2:])) for (g, i), v in sums.items()]
            kinds_ = [*(fields.get(c) for c in own), pa.int32(), pa.float64(), pa.float64(), pa.int64(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds_)], names=[*own, "try", "relative", "absolute", "n", "under", "over"])

    return keys.mapInArrow(run, kinds + _PARTIAL)


def _ask_joined(keys: DataFrame, packed: DataFrame, kind: str, tries: list[Try], by: list[str], adding: bool, d: int) -> DataFrame:
    """The same by joins: each try's clusters by position with the keys' positions."""
    kinds = "".join(f"{c} {packed.schema[c].dataType.simpleString()}, " for c in by)

    def cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                t = tries[batch.column("try")[k].as_py()]
                bits = batch.column("indicators")[k].as_py()
                inds = wire.unpack_bits(bits, t.width, t.mu) if bits else np.zeros(t.width, np.int8)
                value = kernels.expand(inds, np.asarray(batch.column("reps")[k].values), t.lam)
                columns = [*(pa.repeat(batch.column(c)[k], t.width) for c in (*by, "try")), pa.array(np.arange(t.width, dtype=np.int32)), pa.array(value)]
                yield pa.RecordBatch.from_arrays(columns, names=[*by, "try", "pos", "val"])

    every = packed.select(*by, "try", "reps", "indicators").mapInArrow(cells, f"{kinds}try int, pos int, val double")
    which = keys.sparkSession.createDataFrame([(i, t.width) for i, t in enumerate(tries)], "try int, width long")
    places = F.array(*[F.struct((F.col(f"w{i}") % F.col("width")).cast("int").alias("pos"), (F.col(f"s{i}") if kind == "count" else F.lit(1)).alias("sign")) for i in range(d)])
    own = [] if adding else by
    asked = keys.select(*own, "key", "f", *[c for c in keys.columns if c[0] in "ws" and c[1:].isdigit()]).crossJoin(F.broadcast(which))
    if adding:
        asked = asked.crossJoin(F.broadcast(packed.select(*by).distinct()))
    each = asked.select(*by, "key", "f", "try", F.inline(places)).join(every, [*by, "try", "pos"], "left").withColumn("val", F.coalesce("val", F.lit(0.0)))
    one = sketches.estimate(each, replace(SketchSpec(kind, 1), d=d), [*by, "key", "f", "try"])
    answers = one.groupBy(*own, "key", "f", "try").agg(F.sum("est").alias("est")) if adding else one
    away = F.abs(F.col("est") - F.col("f"))
    return answers.groupBy(*own, "try").agg(F.sum(away / F.greatest("f", F.lit(1))).alias("relative"), F.sum(away).alias("absolute"), F.count("*").alias("n"), F.count_if(F.col("est") < F.col("f")).alias("under"), F.count_if(F.col("est") > F.col("f")).alias("over"))
