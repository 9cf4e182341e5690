"""Queries of learning with sketched gradients."""

from __future__ import annotations

from pyspark.sql import functions as F

from sketchpress.learning import gradients as G
from sketchpress.plans.core import query


def rows_sql(target: str) -> str:
    y = "ln(n_chars::DOUBLE)" if target == "length" else f"{target}::DOUBLE"
    return rf"""SELECT doc_id, y, feature, v / sqrt(sum(v * v) OVER (PARTITION BY doc_id)) AS x FROM (
  SELECT doc_id, y, feature, ln(1.0 + count(*)) AS v FROM (
    SELECT doc_id, y, (('0x' || substr(md5(token), 1, 8))::BIGINT % {G.FEATURES})::INTEGER AS feature FROM (
      SELECT d.doc_id, {y} AS y, unnest(string_split_regex(lower(text), '[^\p{{L}}]+')) AS token FROM documents d JOIN labels l ON d.doc_id = l.doc_id) WHERE token <> '')
  GROUP BY doc_id, y, feature)"""


@query(f"SELECT feature, round(sum((0.5 - y) * x), 6) + 0.0 AS g FROM ({rows_sql('quality')}) GROUP BY feature")
def lr_exact_step(spark, d):
    """The gradient of the logistic loss at weights of 0."""
    return G.instances(spark, d).groupBy("feature").agg((F.round(F.sum((0.5 - F.col("y")) * F.col("x")), 6) + 0.0).alias("g"))


@query(f"SELECT feature, round(sum((0.0 - y) * x), 6) + 0.0 AS g FROM ({rows_sql('length')}) GROUP BY feature")
def linreg_exact_step(spark, d):
    return G.instances(spark, d, "length").groupBy("feature").agg((F.round(F.sum((0.0 - F.col("y")) * F.col("x")), 6) + 0.0).alias("g"))


@query(f"SELECT round(avg(ln(1 + exp(-abs(z))) + greatest(z, 0) - y * z), 6) AS loss FROM (SELECT doc_id, y, sum(x * ((feature % 7) - 3) / 10.0) AS z FROM ({rows_sql('quality')}) GROUP BY doc_id, y)")
def ml_loss(spark, d):
    """Cross-entropy of fixed weights."""
    z = G.instances(spark, d).groupBy("doc_id", "y").agg(F.sum(F.col("x") * (F.col("feature") % 7 - 3) / 10.0).alias("z"))
    return z.agg(F.round(F.avg(F.log(1 + F.exp(-F.abs("z"))) + F.greatest(F.col("z"), F.lit(0.0)) - F.col("y") * F.col("z")), 6).alias("loss"))


@query(f"SELECT round(avg((0.01 * s - y) * (0.01 * s - y)), 6) AS loss FROM (SELECT doc_id, y, sum(x * (feature % 7 - 3)) AS s FROM ({rows_sql('length')}) GROUP BY doc_id, y)")
def squared_loss(spark, d):
    """Mean squared error of fixed weights."""
    z = G.instances(spark, d, "length").groupBy("doc_id", "y").agg(F.sum(F.col("x") * (F.col("feature") % 7 - 3)).alias("s"))
    away = 0.01 * F.col("s") - F.col("y")
    return z.agg(F.round(F.avg(away * away), 6).alias("loss"))


MODES = ["exact", "small", "compressed"]
_CURVE = "mode string, epoch int, loss double, accuracy double"


def _curves(spark, rows, loss: str, rate: float, epochs: int, features: int | None = None, **codec):
    """Loss and accuracy by epoch of the three ways to send gradients, and how far above the exact run's the loss is."""
    found = G.train(rows, [G.Codec(mode, **codec) for mode in MODES], epochs, rate, loss, features)
    curve = spark.createDataFrame([(m, e, x, None if a != a else a) for m, e, x, a in found], _CURVE)
    exact = curve.where("mode = 'exact'").select("epoch", F.col("loss").alias("exact_loss"))
    return curve.join(exact, "epoch").select("mode", "epoch", "loss", "accuracy", (F.col("loss") - F.col("exact_loss")).alias("above_exact"))


@query()
def lr_codec_curve(spark, d):
    """Quality of labelled documents from their hashed words, 30 epochs."""
    return _curves(spark, G.instances(spark, d), "logistic", 4.0, 30)


@query()
def lr_codec_curve_toxic(spark, d):
    return _curves(spark, G.instances(spark, d, "toxic"), "logistic", 4.0, 30)


@query()
def lr_codec_curve_embeddings(spark, d):
    """One label of the embeddings against the rest: few dense features, so few entries to hide errors among."""
    return _curves(spark, G.embedded(spark, d), "logistic", 4.0, 30, 64, bytes_share=1 / 3)


@query()
def lr_codec_curve_narrow(spark, d):
    """The same as lr_codec_curve with counters of 8 bits, at which indicators cost the most."""
    return _curves(spark, G.instances(spark, d), "logistic", 4.0, 30, counter_bits=8)


@query()
def linreg_codec_curve(spark, d):
    """The logarithm of a document's length from its hashed words, by least squares, 60 epochs."""
    return _curves(spark, G.instances(spark, d, "length"), "squared", 0.5, 60)


@query()
def linreg_epochs_to_loss(spark, d):
    """Epochs that each way takes to the loss that small sketches have after 20, 40 and 60 epochs; null: more than 60."""
    curve = linreg_codec_curve(spark, d)
    targets = curve.where("mode = 'small' and epoch in (20, 40, 60)").select(F.col("epoch").alias("small_epochs"), F.col("loss").alias("target"))
    first = F.min(F.when(F.col("loss") <= F.col("target"), F.col("epoch")))
    return curve.crossJoin(F.broadcast(targets)).groupBy("mode", "small_epochs", "target").agg(first.alias("epochs"))
