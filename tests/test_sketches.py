import numpy as np
import pytest
from pyspark.sql import functions as F

from sketchpress.functions import hashing, keys
from sketchpress.operators import compress, folds, kernels, measures, queries, sketches, wire
from sketchpress.sources import streams
from sketchpress.spec import CompressSpec, SketchSpec

W = 1 << 10


@pytest.fixture(scope="module")
def tok(spark, tiny):
    return streams.tokens(spark, tiny).select(F.col("token").alias("key")).cache()


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


def test_folds_are_sketches_of_the_small_width(spark, tok):
    spec = SketchSpec("cm", W)
    sketch = sketches.build(tok, spec)
    strided = folds.fold(sketch, spec, 8, "sum", strided=True)
    assert rows(strided) == rows(sketches.build(tok, SketchSpec("cm", W // 8)).select(F.col("pos").alias("slot"), "val"))
    total = sketch.agg(F.sum("val")).first()[0]
    error = measures.compression_error(sketch, folds.unfold(folds.fold(sketch, spec, 8, "sum"), spec, 8)).first()[0]
    assert error == 7 * total


@pytest.mark.parametrize("kind", ["cm", "count", "minmax"])
def test_merging_is_the_sketch_of_the_union(spark, tok, kind):
    spec = SketchSpec(kind, W)
    stream = tok.withColumn("value", F.pmod(F.xxhash64("key"), F.lit(50)))
    parts = [stream.where(F.pmod(F.hash("key", "value"), F.lit(3)) == i) for i in range(3)]
    assert rows(sketches.merge([sketches.build(p, spec) for p in parts], spec)) == rows(sketches.build(stream, spec).select("pos", "val"))


def test_conservative_update_lies_between(spark, tiny):
    spec = SketchSpec("cu", 256)
    stream = streams.event_keys(spark, tiny)
    cu = sketches.build_conservative(stream, spec, [], order=("ts", "event_id"))
    cm = sketches.build(stream, SketchSpec("cm", 256))
    keys_ = sketches.key_counts(stream)
    both = sketches.query(cu, keys_, spec).join(sketches.query(cm, keys_, spec).select("key", F.col("est").alias("cm")), "key")
    assert both.where("est < f or est > cm").count() == 0 and both.where("est < cm").count() > 0
    assert rows(sketches.conservative_by_expression(stream.where("event_id < 200"), SketchSpec("cu", 32, 2), ["ts", "event_id"])) == rows(
        sketches.build_conservative(stream.where("event_id < 200"), SketchSpec("cu", 32, 2), [], order=("ts", "event_id")).select("pos", "val"))
    with pytest.raises(ValueError):
        sketches.merge([cu, cu], spec)


@pytest.mark.parametrize("kind, mu", [("cm", 1), ("cm", 3), ("count", 2), ("minmax", 2)])
def test_plans_over_groups_same_as_kernel(spark, tok, kind, mu):
    spec, how = SketchSpec(kind, W - 3), CompressSpec("ic", 8, mu, iters=3)
    stream = tok.limit(4000).withColumn("value", F.pmod(F.xxhash64("key"), F.lit(50)))
    sketch = sketches.build(stream, spec).cache()
    if kind == "minmax":
        sketch = spark.createDataFrame([(p, p * 7 % 50) for p in range(W - 3)], "pos int, val long")
    cells, reps = compress.iterate_groups(sketches.to_groups(sketch, spec, 8), spec, how, every=2)
    got = {r.pos: (r.ind, round(r.val, 9)) for r in compress.cells_of(cells, reps, 8).collect()}
    kernel = compress.compress(sketch, spec, how)
    want = {r.pos: (r.ind, round(r.val, 9)) for r in compress.long_clusters(kernel).collect()}
    assert got == want and len(got) == W - 3


@pytest.mark.parametrize("kind, how", [("cm", CompressSpec("dp", 8)), ("cm", CompressSpec("ic", 8, 3)), ("count", CompressSpec("ic", 8, 2)), ("minmax", CompressSpec("ic", 8, 2))])
def test_direct_answers_same_as_inflated(spark, tok, kind, how):
    spec = SketchSpec(kind, W)
    stream = tok.withColumn("value", F.pmod(F.xxhash64("key"), F.lit(50)))
    sketch = sketches.build(stream, spec)
    clustered = compress.compress(sketch, spec, how).cache()
    keys_ = stream.groupBy("key").agg(F.min("value").alias("least"), F.count("*").alias("f"))
    inflated = sketches.query(compress.long_clusters(clustered), keys_, spec)
    sent = queries.direct_sent(clustered, keys_, spec)
    joined = queries.direct_sent(clustered, keys_, spec, max_bytes=0)
    near = lambda df: {r.key: round(float(r.est), 6) for r in df.collect()}
    assert near(inflated) == near(sent) == near(joined)
    original = sketches.query(sketch, keys_, spec).select("key", F.col("est").alias("o"))
    both = sent.join(original, "key")
    if kind == "cm":
        assert both.where("est < o or o < f").count() == 0
    if kind == "minmax":
        assert both.where("est > o or o > least").count() == 0


def test_methods_rank_as_published(spark, small):
    stream = streams.tokens(spark, small).select(F.col("token").alias("key"))
    spec = SketchSpec("cm", 1 << 17)
    found = sketches.build(stream, spec).toPandas()
    a = np.zeros(spec.width, dtype=np.int64)
    a[found.pos] = found.val
    keys_ = sketches.key_counts(stream).select("key", "f", *[p.alias(f"p{i}") for i, p in enumerate(hashing.positions("key", spec))]).toPandas()
    at, f = keys_[["p0", "p1", "p2"]].to_numpy(), keys_.f.to_numpy()
    are = lambda counters: float((np.abs(counters[at].min(axis=1) - f) / f).mean())
    grouped = a.reshape(-1, 8)
    error = {"none": are(a), "sum": are(np.repeat(grouped.sum(1), 8)), "max": are(np.repeat(grouped.max(1), 8)), "dp": are(K(a))}
    error |= {f"ic{mu}": are(kernels.expand(*kernels.iterate(a, 8, mu)[:2], 8)) for mu in (1, 2, 3, 4)}
    assert error["none"] < error["dp"] < error["max"] < error["sum"]
    assert error["none"] < error["ic4"] < error["ic3"] < error["ic2"] < error["ic1"] < error["max"]
    assert error["dp"] < error["ic1"]
    for how, mu in (("dp", 1), ("ic3", 3), ("ic4", 4)):  # at equal bytes too
        lam = wire.fold_for_bytes(spec, CompressSpec("ic", 8, mu))
        groups, _ = kernels.grouped(a, lam)
        assert error[how] < are(np.repeat(groups.max(1), lam)[: len(a)])


def K(a):
    return kernels.expand(*kernels.optimal(a, 8)[:2], 8)


def test_keys_with_nulls_patterns_and_layouts(spark):
    df = spark.createDataFrame([("a", None, 1), ("a", "", 1), (None, "a", 1), ("a\x1fb", "c", 2), ("a", "b", 2)], "x string, y string, z int")
    exact = keys.exact_key(df, ["x", "y"])
    assert exact.select("key").distinct().count() == 5
    assert keys.partial_key(df, ["x", "y", "z"], "*, *, z").select("key").distinct().count() == 2
    for wrong in ("x", "*,*,*"):
        with pytest.raises(ValueError):
            keys.partial_key(df, ["x", "y", "z"], wrong)
    for spec in (SketchSpec("cm", 300, 6, seed=5), SketchSpec("cm", 300, 3, hash="native"), SketchSpec("cm", 300, 3, layout="rows")):
        sketch = sketches.build(exact, spec)
        assert sketch.agg(F.sum("val")).first()[0] == 5 * spec.d
        assert sketches.query(sketch, sketches.key_counts(exact), spec).where("est < f").count() == 0
    weighted = sketches.build(exact, SketchSpec("cm", 300), weight=F.col("z"))
    assert weighted.agg(F.sum("val")).first()[0] == 7 * 3
    empty = sketches.build(exact.limit(0), SketchSpec("cm", 300))
    assert [r.est for r in sketches.query(empty, exact.select("key").limit(1), SketchSpec("cm", 300)).collect()] == [0]
    even = SketchSpec("count", 300, 2)
    assert sketches.query(sketches.build(exact, even), exact.select("key").distinct(), even).count() == 5
