"""Linear models over sparse rows: gradients of each worker, coded, sent as a min-max sketch, and averaged.

A worker codes the size of each gradient entry as one of CODES quantiles, by sign, and keeps the codes in a min-max
sketch. That sketch under-estimates, so a decoded entry is never larger than it was and never of the other sign. It is
built wide and compressed, or built small, or the entries are sent as they are.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchpress.functions.hashing import word
from sketchpress.operators import kernels
from sketchpress.sources.tables import table

FEATURES = 1 << 16
WORKERS = 8
CODES = 128


@dataclass(frozen=True)
class Codec:
    """mode: exact, small or compressed. bytes_share: of the bytes of exact entries, those that the sketch may take."""

    mode: str = "compressed"
    bytes_share: float = 1 / 6
    lam: int = 4
    mu: int = 3
    d: int = 1
    counter_bits: int = 32

    def width(self, entries: int) -> int:
        """Counters that the bytes allow: of the small sketch, or of the wide one before it is compressed."""
        bits = self.bytes_share * entries * 32
        if self.mode == "small":
            return max(1, int(bits / self.counter_bits))
        return max(self.lam, int(bits / (self.counter_bits / self.lam + self.mu)))


def instances(spark: SparkSession, folder: str, target: str = "quality") -> DataFrame:
    """(doc_id, worker, feature, x, y): hashed words of labelled documents, ln(1 + count) with rows of length 1.

    target quality or toxic is a label of 0 or 1; length is the logarithm of the number of characters.
    """
    docs, labels = table(spark, folder, "documents"), table(spark, folder, "labels")
    y = F.log(F.col("n_chars").cast("double")) if target == "length" else F.col(target).cast("double")
    rows = docs.join(labels, "doc_id").select("doc_id", y.alias("y"), F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("token")).where("token <> ''")
    counts = rows.groupBy("doc_id", "y", (word(F.col("token"), 0) % FEATURES).cast("int").alias("feature")).agg(F.count("*").alias("n"))
    valued = counts.withColumn("v", F.log(1.0 + F.col("n")))
    norms = valued.groupBy("doc_id").agg(F.sqrt(F.sum(F.col("v") * F.col("v"))).alias("norm"))
    return valued.join(norms, "doc_id").select("doc_id", (F.col("doc_id") % WORKERS).cast("int").alias("worker"), "feature", (F.col("v") / F.col("norm")).alias("x"), "y")


def _hashes(features: np.ndarray, width: int, d: int) -> np.ndarray:
    x = features.astype(np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15) + np.arange(1, d + 1, dtype=np.uint64) * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(31)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(29)
    return (x % np.uint64(width)).astype(np.int64)


def encode(g: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Codes by quantile of the size, and each code's mean size, which never falls with the code."""
    size = np.abs(g)
    cuts = np.quantile(size, np.arange(1, CODES) / CODES)
    code = np.searchsorted(cuts, size, side="left")
    count = np.bincount(code, minlength=CODES)
    mean = np.bincount(code, weights=size, minlength=CODES) / np.maximum(count, 1)
    return code, np.maximum.accumulate(np.where(count > 0, mean, 0))


def sent_codes(features: np.ndarray, code: np.ndarray, codec: Codec) -> np.ndarray:
    """The codes as the min-max sketch of the codec's size gives them back."""
    width = codec.width(len(code))
    at = _hashes(features, width, codec.d)
    counters = np.full(width, np.inf)
    for j in range(codec.d):
        np.minimum.at(counters, at[:, j], code)
    if codec.mode == "compressed":
        counters[np.isinf(counters)] = np.nan
        indicators, reps, _ = kernels.iterate(counters, codec.lam, codec.mu, "min")
        counters = kernels.expand(indicators, reps, codec.lam)
    return counters[at].max(axis=1)


def through_codec(features: np.ndarray, g: np.ndarray, codec: Codec) -> np.ndarray:
    """What the server gets of a worker's entries."""
    if codec.mode == "exact":
        return g
    out = np.zeros_like(g)
    for sign in (-1, 1):
        some = np.sign(g) == sign
        if not some.any():
            continue
        code, value = encode(g[some])
        got = sent_codes(features[some], code, codec)
        out[some] = sign * value[got.astype(int)]
    return out


def embedded(spark: SparkSession, folder: str, label: int = 0) -> DataFrame:
    """instances of the embeddings: a feature per dimension, rows of length 1, y whether the label is this one."""
    rows = table(spark, folder, "embeddings").select("vec_id", (F.col("label") == label).cast("double").alias("y"), F.transform("embedding", lambda v: v.cast("double")).alias("e"))
    norm = F.sqrt(F.aggregate("e", F.lit(0.0), lambda total, v: total + v * v))
    each = rows.select(F.col("vec_id").alias("doc_id"), "y", norm.alias("norm"), F.posexplode("e").alias("feature", "v")).where("norm > 0")
    return each.select("doc_id", (F.col("doc_id") % WORKERS).cast("int").alias("worker"), "feature", (F.col("v") / F.col("norm")).alias("x"), "y")


_BLOCK = "worker int, y array<double>, first array<int>, feature array<int>, x array<double>"


def blocks(rows: DataFrame, entries: int = 1 << 18) -> DataFrame:
    """instances in blocks of about so many entries, whole documents each; a worker's blocks are in one partition."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def made(table: pa.Table) -> Iterator[pa.RecordBatch]:
            worker, doc = (table[c].to_numpy() for c in ("worker", "doc_id"))
            first = np.flatnonzero(np.r_[True, (doc[1:] != doc[:-1]) | (worker[1:] != worker[:-1])])
            y, feature, x = (table[c].to_numpy() for c in ("y", "feature", "x"))
            for w in np.unique(worker):
                lo, hi = np.searchsorted(worker, [w, w + 1])
                own = first[(first >= lo) & (first < hi)]
                lists = [pa.array([v], pa.list_(t)) for v, t in ((y[own], pa.float64()), ((own - lo).astype(np.int32), pa.int32()), (feature[lo:hi], pa.int32()), (x[lo:hi], pa.float64()))]
                yield pa.RecordBatch.from_arrays([pa.array([w], pa.int32()), *lists], names=["worker", "y", "first", "feature", "x"])

        for batch in batches:
            if batch.num_rows:
                held.append(batch)
            if sum(b.num_rows for b in held) >= entries:
                table = pa.Table.from_batches(held).combine_chunks()
                doc = table["doc_id"].to_numpy()
                cut = int(np.flatnonzero(doc != doc[-1])[-1]) + 1 if (doc != doc[-1]).any() else 0
                if cut:  # the last document may go on
                    yield from made(table.slice(0, cut))
                    held = table.slice(cut).to_batches()
        if held:
            yield from made(pa.Table.from_batches(held).combine_chunks())

    ordered = rows.select("worker", "doc_id", "feature", "x", "y").repartition(WORKERS, "worker").sortWithinPartitions("worker", "doc_id")
    return ordered.mapInArrow(run, _BLOCK)


def _step(made: DataFrame, weights: list[np.ndarray], codecs: list[Codec], loss: str) -> pa.Table:
    """(mode, feature, g, n, loss, right): for each mode, the workers' decoded gradients added up; beside the last feature,
    the intercept, the number of instances and their loss and right answers at these weights. A task adds up its
    workers' blocks one at a time."""
    sent, size = made.sparkSession.sparkContext.broadcast(weights), len(weights[0])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, list] = {}
        for batch in batches:
            for row in range(batch.num_rows):
                y, first, feature, x = (np.asarray(batch.column(c)[row].values) for c in ("y", "first", "feature", "x"))
                doc = np.repeat(np.arange(len(y)), np.diff(np.r_[first, len(x)]))
                own = sums.setdefault(batch.column("worker")[row].as_py(), [[np.zeros(size), 0, 0.0, 0] for _ in codecs])
                for w, total in zip(sent.value, own):
                    z = np.bincount(doc, weights=x * w[feature], minlength=len(y)) + w[-1]
                    residual = (1 / (1 + np.exp(-z)) if loss == "logistic" else z) - y
                    total[0] += np.bincount(feature, weights=residual[doc] * x, minlength=size)
                    total[0][-1] += residual.sum()
                    total[1] += len(y)
                    total[2] += (np.log1p(np.exp(-np.abs(z))) + np.maximum(z, 0) - y * z).sum() if loss == "logistic" else (residual**2).sum()
                    total[3] += int(((z > 0) == y).sum()) if loss == "logistic" else 0
        for own in sums.values():
            for mode, (codec, (g, n, lost, right)) in enumerate(zip(codecs, own)):
                at = np.flatnonzero(g[:-1])
                decoded = np.r_[through_codec(at, g[at], codec), g[-1]]
                last = lambda v, t: pa.array(np.r_[np.zeros(len(at)), v].astype(t))
                columns = [pa.array(np.full(len(at) + 1, mode, np.int32)), pa.array(np.r_[at, size - 1].astype(np.int32)), pa.array(decoded), last(n, np.int64), last(lost, np.float64), last(right, np.int64)]
                yield pa.RecordBatch.from_arrays(columns, names=["mode", "feature", "g", "n", "loss", "right"])

    each = made.mapInArrow(run, "mode int, feature int, g double, n long, loss double, right long")
    return each.groupBy("mode", "feature").agg(*[F.sum(c).alias(c) for c in ("g", "n", "loss", "right")]).toArrow()


def train(rows: DataFrame, codecs: list[Codec], epochs: int = 30, rate: float = 4.0, loss: str = "logistic", features: int | None = None) -> list[tuple[str, int, float, float]]:
    """(mode, epoch, mean loss, share of right answers) after each epoch of full-batch descent, for all codecs side by side:
    a job an epoch, which takes the weights, of one number a feature, along. For squared loss the share is NaN."""
    made = blocks(rows).persist()
    size, out = (features or FEATURES) + 1, []
    weights = [np.zeros(size) for _ in codecs]
    for epoch in range(epochs + 1):
        sums = _step(made, weights, codecs, loss)
        mode, feature = sums["mode"].to_numpy(), sums["feature"].to_numpy()
        for k, codec in enumerate(codecs):
            some = mode == k
            n, lost, right = (sums[c].to_numpy()[some].sum() for c in ("n", "loss", "right"))
            if epoch:
                out.append((codec.mode, epoch, float(lost / n), float(right / n) if loss == "logistic" else float("nan")))
            g = np.zeros(size)
            g[feature[some]] = sums["g"].to_numpy()[some] / n
            weights[k] = weights[k] - rate * g
    made.unpersist()
    return out
