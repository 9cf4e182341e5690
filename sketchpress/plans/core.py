"""Queries over keys, sketches, compression, questions and measures."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchpress.functions import hashing
from sketchpress.functions.keys import assign_device, device_of, partial_key
from sketchpress.functions.registered import register
from sketchpress.operators import compress, folds, measures, queries, sketches, wire
from sketchpress.operators.evaluate import Try, evaluate, sketches_of
from sketchpress.plans import sql
from sketchpress.sources import streams
from sketchpress.sources.shared import kept
from sketchpress.sources.tables import table
from sketchpress.spec import CompressSpec, SketchSpec

QUERIES: dict = {}
SQL: dict[str, str] = {}
W, LAM = 1 << 14, 8
SMALL_W, SMALL_LAM = 1 << 11, 4
CM, COUNT, MINMAX = SketchSpec("cm", W), SketchSpec("count", W), SketchSpec("minmax", W)
SMALL = SketchSpec("cm", SMALL_W)
CU = SketchSpec("cu", 256)


def query(text: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if text:
            SQL[f.__name__] = text
        return f

    return add


def tok(spark: SparkSession, d: str) -> DataFrame:
    return streams.tokens(spark, d).select(F.col("token").alias("key"))


def counts(stream: DataFrame) -> DataFrame:
    return sketches.key_counts(stream)


# keys and hashes


@query(f"SELECT key, count(*)::BIGINT AS n FROM ({streams.FIVE_SQL}) GROUP BY key")
def key_exact(spark, d):
    return streams.five_tuples(spark, d).groupBy("key").agg(F.count("*").alias("n"))


@query(f"SELECT first_key, count(*)::BIGINT AS n FROM ({streams.FIVE_SQL}) GROUP BY first_key")
def key_partial(spark, d):
    """Suppliers, whatever the other four attributes."""
    keyed = partial_key(streams.five_attributes(spark, d), streams.FIVE, "supplier,*,*,*,*", "first_key")
    return keyed.groupBy("first_key").agg(F.count("*").alias("n"))


@query(f"SELECT key, i, pos FROM ({sql.cells(sql.counts(sql.TOK), W)})")
def hash_positions(spark, d):
    return counts(tok(spark, d)).select("key", F.posexplode(F.array(*hashing.positions("key", CM))).alias("i", "pos"))


@query(f"SELECT key, i, sign FROM ({sql.cells(sql.counts(sql.TOK), W)})")
def hash_signs(spark, d):
    return counts(tok(spark, d)).select("key", F.posexplode(F.array(*hashing.signs("key", CM))).alias("i", "sign"))


@query("SELECT l_partkey, ((((l_partkey % 2147483647) * 48271 + 11) % 2147483647) % 2048)::INTEGER AS pos FROM (SELECT DISTINCT l_partkey FROM lineitem)")
def hash_integer_keys(spark, d):
    return table(spark, d, "lineitem").select("l_partkey").distinct().select("l_partkey", hashing.integer_position("l_partkey", SMALL_W).alias("pos"))


_DEVICE = "(('0x' || substr(md5('d' || chr(31) || key), 1, 8))::BIGINT % 8)::INTEGER"
_FIVE_DEVICE = f"SELECT key, first_key, {_DEVICE} AS device FROM ({streams.FIVE_SQL})"


@query(f"SELECT device, count(*)::BIGINT AS n FROM ({_FIVE_DEVICE}) GROUP BY device")
def device_assign(spark, d):
    return assign_device(streams.five_tuples(spark, d)).groupBy("device").agg(F.count("*").alias("n"))


@query(f"SELECT DISTINCT key, device FROM ({_FIVE_DEVICE})")
def exact_key_route(spark, d):
    return streams.five_tuples(spark, d).select("key").distinct().withColumn("device", device_of("key"))


# sketches

CM_SQL, COUNT_SQL, MINMAX_SQL = sql.sketch(sql.TOK, W), sql.sketch(sql.TOK, W, "count"), sql.sketch(streams.PART_SQL, W, "minmax")
TOK_KEYS = sql.counts(sql.TOK)


@query(CM_SQL)
def cm_build(spark, d):
    return sketches.build(tok(spark, d), CM)


@query(sql.answers(CM_SQL, TOK_KEYS, W))
def cm_query(spark, d):
    stream = tok(spark, d)
    return sketches.query(sketches.build(stream, CM), counts(stream), CM)


@query(CM_SQL)
def cm_merge(spark, d):
    stream = assign_device(tok(spark, d), devices=4)
    return sketches.merge([sketches.build(stream.where(F.col("device") == i).select("key"), CM) for i in range(4)], CM)


@query(COUNT_SQL)
def count_build(spark, d):
    return sketches.build(tok(spark, d), COUNT)


@query(sql.answers(COUNT_SQL, TOK_KEYS, W, "count"))
def count_query(spark, d):
    stream = tok(spark, d)
    return sketches.query(sketches.build(stream, COUNT), counts(stream), COUNT)


PART_LEAST = f"SELECT key, min(value)::BIGINT AS f FROM ({streams.PART_SQL}) GROUP BY key"


@query(MINMAX_SQL)
def minmax_build(spark, d):
    return sketches.build(streams.part_keys(spark, d), MINMAX)


@query(sql.answers(MINMAX_SQL, PART_LEAST, W, "minmax"))
def minmax_query(spark, d):
    pairs = streams.part_keys(spark, d)
    return sketches.query(sketches.build(pairs, MINMAX), pairs.groupBy("key").agg(F.min("value").alias("f")), MINMAX)


_CU_STREAM = f"SELECT key, device, row_number() OVER (PARTITION BY device ORDER BY ts, event_id) AS n FROM (SELECT *, {_DEVICE} AS device FROM ({streams.EVENT_SQL}))"
CU_SQL = sql.conservative(_CU_STREAM, CU.width, CU.d)


def _cu_stream(spark, d) -> DataFrame:
    return assign_device(streams.event_keys(spark, d).select("key", "ts", "event_id"))


def _cu(spark, d) -> DataFrame:
    return sketches.build_conservative(_cu_stream(spark, d), CU, ["device"], order=("ts", "event_id"))


@query(CU_SQL)
def cu_build(spark, d):
    """Conservative sketches of all events, one per device."""
    return _cu(spark, d)


_CU_KEYS = f"SELECT device, key, count(*)::BIGINT AS f FROM ({_CU_STREAM}) GROUP BY ALL"
_CU_CELLS = sql.cells(_CU_KEYS, CU.width, CU.d, "device, key, f")


@query(CU_SQL.replace("SELECT device, k::INTEGER", ", sketch AS (SELECT device, k::INTEGER") + f") SELECT device, key, f, min(coalesce(val, 0)) AS est FROM ({_CU_CELLS}) c LEFT JOIN sketch USING (device, pos) GROUP BY ALL")
def cu_query(spark, d):
    """Every key of all events, with its count and the answer of its device's conservative sketch."""
    keys = sketches.key_counts(_cu_stream(spark, d), ["device"])
    return sketches.query(_cu(spark, d), keys, CU, ["device"])


@query()
def cu_whole_stream(spark, d):
    """One conservative sketch of all events, whatever the device: a single order, so a single task."""
    return sketches.build_conservative(streams.event_keys(spark, d), SketchSpec("cu", 64, d=2), [], order=("ts", "event_id"))


@query(f"SELECT g::INTEGER AS group_id, list(val ORDER BY pos) AS counters FROM (SELECT pos, val, pos // {LAM} + 1 AS g FROM ({sql.dense(CM_SQL, W)})) GROUP BY g")
def sketch_groups(spark, d):
    return sketches.to_groups(sketches.build(tok(spark, d), CM), CM, LAM)


@query(f"SELECT round(1 - count(*) / {W}, 6) AS zero_share FROM ({CM_SQL}) WHERE val <> 0")
def zero_share(spark, d):
    return sketches.zero_share(sketches.build(tok(spark, d), CM), CM)


@query(f"SELECT key, est FROM ({sql.answers(CM_SQL, TOK_KEYS, W)}) ORDER BY est DESC, key LIMIT 20")
def heavy_hitters(spark, d):
    """The top 20 by estimate."""
    return queries.heavy_hitters(cm_query(spark, d).select("key", "est"), 20)


@query(TOK_KEYS)
def exact_counts(spark, d):
    return counts(tok(spark, d))


@query()
def builtin_comparators(spark, d):
    """Sizes and answers of the engine's own sketches beside the exact ones."""
    counted = kept(counts(tok(spark, d)))
    small = counted.agg(
        F.length(F.count_min_sketch("key", F.lit(0.001), F.lit(0.99), F.lit(1))).alias("cms_bytes"), F.approx_count_distinct("key").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("key")).alias("hll"),
        F.kll_sketch_get_quantile_bigint(F.kll_sketch_agg_bigint("f"), F.lit(0.99)).alias("kll_99"), F.percentile("f", F.lit(0.99)).alias("exact_99"), F.count("*").alias("exact"),
    )
    top = tok(spark, d).agg(F.expr("approx_top_k(key, 20)").alias("t")).select(F.transform("t", lambda x: x["item"]).alias("approx_top"))
    best = counted.orderBy(F.desc("f"), "key").limit(20).agg(F.collect_list("key").alias("best"))
    return small.crossJoin(top).crossJoin(best).withColumn("top_found", F.size(F.array_intersect("approx_top", "best"))).drop("approx_top", "best")


# folds and small sketches


def _cm(spark, d) -> DataFrame:
    return sketches.build(tok(spark, d), CM)


@query(sql.folded(CM_SQL, LAM, "sum"))
def sum_fold(spark, d):
    return folds.fold(_cm(spark, d), CM, LAM, "sum")


@query(sql.folded(CM_SQL, LAM, "sum", W, True))
def sum_fold_strided(spark, d):
    return folds.fold(_cm(spark, d), CM, LAM, "sum", strided=True)


@query(sql.folded(CM_SQL, LAM, "max"))
def max_fold(spark, d):
    return folds.fold(_cm(spark, d), CM, LAM, "max")


@query(sql.folded(MINMAX_SQL, LAM, "min"))
def min_fold(spark, d):
    return folds.fold(sketches.build(streams.part_keys(spark, d), MINMAX), MINMAX, LAM, "min")


def _fold_answers(how: str) -> str:
    return sql.answers(sql.unfolded(sql.folded(CM_SQL, LAM, how), LAM, W), TOK_KEYS, W)


def _folded_answers(spark, d, how: str) -> DataFrame:
    stream = tok(spark, d)
    folded = folds.fold(sketches.build(stream, CM), CM, LAM, how)
    return sketches.query(folds.unfold(folded, CM, LAM), counts(stream), CM)


@query(_fold_answers("sum"))
def sumfold_query(spark, d):
    return _folded_answers(spark, d, "sum")


@query(_fold_answers("max"))
def maxfold_query(spark, d):
    return _folded_answers(spark, d, "max")


@query(sql.answers(sql.sketch(sql.TOK, W // LAM), TOK_KEYS, W // LAM))
def direct_small(spark, d):
    stream, spec = tok(spark, d), SketchSpec("cm", W // LAM)
    return sketches.query(sketches.build(stream, spec), counts(stream), spec)


_RUNGS = [W >> k for k in range(4)]


@query("SELECT width, bytes, in_use, total, fits, fits AND width = max(CASE WHEN fits THEN width END) OVER () AS chosen, sum(bytes) OVER ()::BIGINT AS ladder_bytes FROM ("
    + " UNION ALL ".join(f"SELECT {w}::BIGINT AS width, {4 * w}::BIGINT AS bytes, count(*)::BIGINT AS in_use, sum(val)::BIGINT AS total, {4 * w} <= {W} AS fits FROM ({sql.sketch(sql.TOK, w)})" for w in _RUNGS) + ")")
def size_ladder(spark, d):
    """Sketches of four sizes, each half of the one before: what is sent at a budget, and what all of them take."""
    return folds.size_ladder(tok(spark, d), CM, budget_bytes=W)


@query()
def lossless_bytes(spark, d):
    return folds.lossless_bytes(_cm(spark, d), CM)


# the optimal assignment

PART_CM_SQL = sql.sketch(streams.PART_SQL, SMALL_W)
DP = CompressSpec("dp", SMALL_LAM)


def _part_cm(spark, d) -> DataFrame:
    return sketches.build(streams.part_keys(spark, d), SMALL)


@query(sql.optimal_price(PART_CM_SQL, SMALL_W, SMALL_LAM))
def dp_cost(spark, d):
    return compress.compress(_part_cm(spark, d), SMALL, DP).select("comp_error")


@query(sql.optimal_price(PART_CM_SQL, SMALL_W, SMALL_LAM, True))
def dp_cost_nz(spark, d):
    return compress.compress(_part_cm(spark, d), SMALL, CompressSpec("dp", SMALL_LAM, ignore_zero=True)).select("comp_error")


@query(sql.optimal_price(PART_CM_SQL, SMALL_W, SMALL_LAM))
def dp_blocked_cost(spark, d):
    """The optimum found in blocks by several tasks."""
    groups = sketches.to_groups(_part_cm(spark, d), SMALL, SMALL_LAM)
    cells = groups.join(compress.optimal_in_blocks(groups, SMALL_LAM, per_block=64), "group_id")
    each = cells.select("group_id", F.inline(F.arrays_zip(F.col("counters").alias("v"), F.col("inds").alias("ind"))))
    clusters = each.groupBy(F.col("group_id") + F.col("ind")).agg((F.max("v") * F.count("*") - F.sum("v")).alias("e"))
    return clusters.agg(F.sum("e").cast("double").alias("comp_error"))


_DP_TRY, _DP_TRIES = [Try("dp", W, LAM, 1)], [Try("dp", W, LAM, 1), Try("none", W), Try("sum_fold", W, LAM), Try("max_fold", W, LAM)]
_TOK_GROUP = f"SELECT 0 AS grp, key, f FROM ({TOK_KEYS})"


@query(f"SELECT {W}::INTEGER AS w_o, lam, mu, comp_error, {W // 8}::INTEGER AS indicator_bytes, {W // LAM + 1}::INTEGER AS clusters FROM ({sql.evaluated(_TOK_GROUP, _DP_TRY)})")
def dp_compress(spark, d):
    return compress.compress(_cm(spark, d), CM, CompressSpec("dp", LAM)).select("w_o", "lam", "mu", "comp_error", F.length("indicators").alias("indicator_bytes"), F.size("reps").alias("clusters"))


@query(f"SELECT method, are FROM ({sql.evaluated(_TOK_GROUP, _DP_TRIES)})")
def dp_direct_query(spark, d):
    """Flagship: words, sketch, optimal assignment, direct answers, and their errors beside the two folds'."""
    return evaluate(tok(spark, d), "cm", _DP_TRIES).select("method", "are")


_RANDOM = [(np.random.default_rng(seed).pareto(1.0, 12) * 4).astype(int).tolist() for seed in range(24)]
_RANDOM_SQL = "SELECT * FROM (VALUES " + ", ".join(f"({i}, {p}, {v})" for i, a in enumerate(_RANDOM) for p, v in enumerate(a)) + ") t(id, pos, val)"


def _all_ways(counted: str) -> str:
    return f"""SELECT id, min(e) AS e FROM (SELECT id, m, sum(e) AS e FROM (
  SELECT id, m, pos // 4 + ((m >> pos) & 1) AS c, max(val) * count(*) FILTER ({counted}) - sum(val) AS e FROM ({_RANDOM_SQL}), range(4096) r(m) GROUP BY ALL) GROUP BY id, m) GROUP BY id"""


@query(f"SELECT a.id::INTEGER AS id, a.e::DOUBLE AS comp_error, b.e::DOUBLE AS comp_error_nonzero FROM ({_all_ways('true')}) a JOIN ({_all_ways('val > 0')}) b USING (id)")
def dp_vs_brute_force(spark, d):
    """The optimum of random small arrays; the SQL tries all 4,096 assignments of each."""
    cells = spark.createDataFrame([(i, p, v) for i, a in enumerate(_RANDOM) for p, v in enumerate(a)], "id int, pos int, val long")
    best = lambda zero: compress.compress(cells, SketchSpec("cm", 12), CompressSpec("dp", 4, ignore_zero=zero), ["id"])
    return best(False).select("id", "comp_error").join(best(True).select("id", F.col("comp_error").alias("comp_error_nonzero")), "id")


# the iterative method

IC = CompressSpec("ic", LAM, mu=2, iters=2)


def _iterated(spark, d, spec=CM, how=IC):
    source = streams.part_keys(spark, d) if spec.kind == "minmax" else tok(spark, d)
    sketch = sketches.build(source, spec)
    groups = sketches.to_groups(sketch, spec, how.lam)
    if spec.kind == "minmax":  # counters that hold nothing stay null
        groups = sketches.from_groups(groups, how.lam).join(sketch.withColumnRenamed("val", "v"), "pos", "left")
        groups = groups.groupBy((F.floor(F.col("pos") / how.lam) + 1).cast("int").alias("group_id")).agg(F.sort_array(F.collect_list(F.struct("pos", "v"))).alias("c")).select("group_id", F.transform("c", lambda x: x["v"]).alias("counters"))
    return compress.iterate_groups(groups, spec, how)


def _cells(spark, d, spec=CM, how=IC) -> DataFrame:
    cells, reps = _iterated(spark, d, spec, how)
    return compress.cells_of(cells, reps, how.lam)


IC_PARTS = sql.iterated(CM_SQL, W, LAM, 2, 2)
IC_CELLS = IC_PARTS + "SELECT pos::INTEGER AS pos, ind, (g + ind)::INTEGER AS cluster_id, val::BIGINT AS counter, rep AS val FROM t2 JOIN r2 ON r2.cluster = g + ind"


@query(sql.iterated(CM_SQL, W, LAM, 3, 0) + "SELECT pos::INTEGER AS pos, ind FROM t0")
def ic_init(spark, d):
    return spark.range(W).select(F.col("id").cast("int").alias("pos")).withColumn("ind", hashing.start_indicator(F.col("pos"), 3))


@query(IC_CELLS)
def ic_compress(spark, d):
    return _cells(spark, d)


@query(IC_PARTS + "SELECT sum(abs(rep - val))::DOUBLE AS total_error FROM t2 JOIN r2 ON r2.cluster = g + ind")
def ic_error(spark, d):
    return _cells(spark, d).agg(F.sum(F.abs(F.col("val") - F.col("counter"))).alias("total_error"))


@query(
    IC_PARTS
    + """SELECT 0 AS iteration, (SELECT count(*) FROM t0)::BIGINT AS changed, (SELECT sum(abs(rep - val)) FROM t0 JOIN r0 ON r0.cluster = g + ind)::DOUBLE AS comp_error
UNION ALL SELECT 1, (SELECT count(*) FROM t0 JOIN t1 USING (pos) WHERE t0.ind <> t1.ind), (SELECT sum(abs(rep - val)) FROM t1 JOIN r1 ON r1.cluster = g + ind)::DOUBLE
UNION ALL SELECT 2, (SELECT count(*) FROM t1 JOIN t2 USING (pos) WHERE t1.ind <> t2.ind), (SELECT sum(abs(rep - val)) FROM t2 JOIN r2 ON r2.cluster = g + ind)::DOUBLE"""
)
def ic_trace(spark, d):
    return compress.trace(_cm(spark, d), CM, IC)


_IC_BITS = [Try("ic", W, LAM, mu, iters=3) for mu in (1, 2, 3, 4)]


@query(f"SELECT mu, iterations, comp_error, ({W // LAM - 1} + (1 << mu))::INTEGER AS clusters FROM ({sql.evaluated(_TOK_GROUP, _IC_BITS)})")
def ic_kernel(spark, d):
    """Indicators of 1 to 4 bits by the kernel, three rounds: sizes and errors."""
    sketch, out = kept(_cm(spark, d)), None
    for mu in (1, 2, 3, 4):
        one = compress.compress(sketch, CM, CompressSpec("ic", LAM, mu, iters=3)).select("mu", "iterations", "comp_error", F.size("reps").alias("clusters"))
        out = one if out is None else out.union(one)
    return out


@query(sql.iterated(COUNT_SQL, W, LAM, 2, 2, "mean") + "SELECT pos::INTEGER AS pos, ind, (g + ind)::INTEGER AS cluster_id, round(rep, 6) AS val FROM t2 JOIN r2 ON r2.cluster = g + ind")
def ic_mean_compress(spark, d):
    return _cells(spark, d, COUNT).select("pos", "ind", "cluster_id", F.round("val", 6).alias("val"))


IC_MIN = sql.iterated(MINMAX_SQL, W, LAM, 2, 2, "min", absent=True)


@query(IC_MIN + "SELECT pos::INTEGER AS pos, ind, (g + ind)::INTEGER AS cluster_id, rep AS val FROM t2 JOIN r2 ON r2.cluster = g + ind")
def ic_min_compress(spark, d):
    return _cells(spark, d, MINMAX).where("counter is not null").select("pos", "ind", "cluster_id", "val")


# questions


@query(IC_PARTS + sql.answers(f"SELECT pos, rep AS val FROM t2 JOIN r2 ON r2.cluster = g + ind", TOK_KEYS, W))
def direct_cm(spark, d):
    return queries.direct(_cells(spark, d), counts(tok(spark, d)), CM)


@query(sql.iterated(COUNT_SQL, W, LAM, 2, 2, "mean") + "SELECT key, f, round(est, 6) AS est FROM (" + sql.answers("SELECT pos, rep AS val FROM t2 JOIN r2 ON r2.cluster = g + ind", TOK_KEYS, W, "count") + ")")
def direct_count(spark, d):
    return queries.direct(_cells(spark, d, COUNT), counts(tok(spark, d)), COUNT).withColumn("est", F.round("est", 6))


@query(IC_MIN + sql.answers("SELECT pos, rep AS val FROM t2 JOIN r2 ON r2.cluster = g + ind", PART_LEAST, W, "minmax"))
def direct_minmax(spark, d):
    keys = streams.part_keys(spark, d).groupBy("key").agg(F.min("value").alias("f"))
    return queries.direct(_cells(spark, d, MINMAX), keys, MINMAX)


@query(SQL["direct_cm"])
def decompress_query(spark, d):
    """The kernel's clusters, inflated to a whole sketch, then asked."""
    clustered = compress.compress(_cm(spark, d), CM, IC)
    return sketches.query(compress.long_clusters(clustered).select("pos", "val"), counts(tok(spark, d)), CM)


@query(SQL["direct_cm"])
def direct_sent_query(spark, d):
    """The packed sketch in every task, asked by key."""
    return queries.direct_sent(compress.compress(_cm(spark, d), CM, IC), counts(tok(spark, d)), CM)


_ABSENT = r"""SELECT DISTINCT key, 0 AS f FROM (SELECT unnest(string_split_regex(lower(text), '[^\p{L}]+')) AS key FROM conversations) WHERE key <> '' AND key NOT IN (SELECT key FROM (""" + sql.TOK + "))"


@query(sql.answers(CM_SQL, _ABSENT, W))
def absent_keys(spark, d):
    """Words of conversations that no document holds; their answers should be near 0."""
    stream = tok(spark, d)
    words = table(spark, d, "conversations").select(F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("key")).where("key <> ''").distinct()
    keys = words.join(stream.distinct(), "key", "left_anti").withColumn("f", F.lit(0))
    return sketches.query(sketches.build(stream, CM), keys, CM)


_DEV_COUNTS = f"SELECT device, key, count(*)::BIGINT AS f FROM ({_FIVE_DEVICE}) GROUP BY ALL"
_DEV_SKETCH = f"SELECT device, pos, sum(f)::BIGINT AS val FROM ({sql.cells(_DEV_COUNTS, SMALL_W, 3, 'device, key, f')}) GROUP BY ALL"


@query(f"SELECT key, device, f, min(coalesce(val, 0)) AS est FROM ({sql.cells(_DEV_COUNTS, SMALL_W, 3, 'device, key, f')}) c LEFT JOIN ({_DEV_SKETCH}) s USING (device, pos) GROUP BY key, device, f")
def exact_key_freq(spark, d):
    stream = assign_device(streams.five_tuples(spark, d))
    keys = sketches.key_counts(stream, ["device"])
    return queries.exact_key_over_devices(sketches.build(stream, SMALL, ["device"]), keys, SMALL)


_PART_COUNTS = f"SELECT device, first_key AS key, count(*)::BIGINT AS f FROM ({_FIVE_DEVICE}) GROUP BY ALL"
_PART_SKETCH = f"SELECT device, pos, sum(f)::BIGINT AS val FROM ({sql.cells(_PART_COUNTS, SMALL_W, 3, 'device, key, f')}) GROUP BY ALL"
_PART_KEYS = f"SELECT key, f, device FROM (SELECT first_key AS key, count(*)::BIGINT AS f FROM ({streams.FIVE_SQL}) GROUP BY ALL) CROSS JOIN (SELECT DISTINCT device FROM ({_PART_SKETCH}))"


@query(f"SELECT key, f, sum(est)::BIGINT AS est FROM (SELECT key, f, device, min(coalesce(val, 0)) AS est FROM ({sql.cells(_PART_KEYS, SMALL_W, 3, 'key, f, device')}) c LEFT JOIN ({_PART_SKETCH}) s USING (device, pos) GROUP BY key, f, device) GROUP BY key, f")
def partial_key_freq(spark, d):
    stream = assign_device(streams.five_tuples(spark, d)).select("device", F.col("first_key").alias("key"))
    return queries.partial_key_over_devices(sketches.build(stream, SMALL, ["device"]), counts(stream), SMALL)


# measures

_CM_ANSWERS, _SUM_ANSWERS, _MAX_ANSWERS = sql.answers(CM_SQL, TOK_KEYS, W), _fold_answers("sum"), _fold_answers("max")


@query(f"SELECT round(avg(abs(f - est) / f), 6) AS are FROM ({_CM_ANSWERS})")
def are(spark, d):
    return measures.relative_error(cm_query(spark, d))


@query(f"SELECT round(sum(abs(f - est)) / count(*), 6) AS aae FROM ({_CM_ANSWERS})")
def aae(spark, d):
    return measures.absolute_error(cm_query(spark, d))


@query(f"SELECT sum(abs(a.val - b.val))::DOUBLE AS total_error, round(sum(abs(a.val - b.val)) / {W}, 6) AS mean_error FROM ({sql.unfolded(sql.folded(CM_SQL, LAM, 'max'), LAM, W)}) a JOIN ({sql.dense(CM_SQL, W)}) b USING (pos)")
def compression_error(spark, d):
    sketch = _cm(spark, d)
    return measures.compression_error(sketch, folds.unfold(folds.fold(sketch, CM, LAM, "max"), CM, LAM))


@query(f"SELECT round((SELECT avg(abs(f - est) / f) FROM ({_SUM_ANSWERS})) / (SELECT avg(abs(f - est) / f) FROM ({_MAX_ANSWERS})), 6) AS factor")
def improvement(spark, d):
    """How many times the relative error of max_fold is that of sum_fold."""
    mean = F.avg(F.abs(F.col("f") - F.col("est")) / F.col("f"))
    worse, better = sumfold_query(spark, d).agg(mean.alias("a")), maxfold_query(spark, d).agg(mean.alias("b"))
    return worse.crossJoin(better).select(F.round(F.col("a") / F.col("b"), 6).alias("factor"))


@query(f"SELECT count(*) FILTER (est < f) AS violations FROM ({_CM_ANSWERS})")
def one_sided(spark, d):
    return measures.one_sided(cm_query(spark, d))


@query(f"SELECT count(*) FILTER (est > f) AS violations FROM ({sql.answers(MINMAX_SQL, PART_LEAST, W, 'minmax')})")
def one_sided_minmax(spark, d):
    return measures.one_sided(minmax_query(spark, d), over=False)


@query(f"SELECT count(*) FILTER (est < f) AS violations FROM ({SQL['cu_query']})")
def one_sided_cu(spark, d):
    return measures.one_sided(cu_query(spark, d))


def _greedy(ts: str) -> str:
    return f"""SELECT t, sum(e)::BIGINT AS total_error FROM (
  SELECT t, CASE WHEN rk <= t THEN 2 * p + 1 ELSE g + (g % 2) END AS c, max(val) * count(*) - sum(val) AS e
  FROM (SELECT val, pos // {2 * LAM} AS p, pos // {LAM} AS g, row_number() OVER (PARTITION BY pos // {2 * LAM} ORDER BY val, pos) AS rk FROM ({sql.dense(CM_SQL, W)})), (SELECT unnest({ts})::INTEGER AS t)
  GROUP BY ALL) GROUP BY t"""


def _dense(spark, d) -> DataFrame:
    return sketches.from_groups(sketches.to_groups(_cm(spark, d), CM, LAM), LAM)


@query(_greedy("[12]"))
def greedy_t_error(spark, d):
    return measures.greedy_totals(_dense(spark, d), LAM, [12])


@query(f"SELECT t, total_error FROM ({_greedy(f'range({2 * LAM + 1})')}) ORDER BY total_error, t LIMIT 1")
def greedy_min(spark, d):
    """The best t, which bounds the optimum."""
    return measures.greedy_totals(_dense(spark, d), LAM, list(range(2 * LAM + 1))).orderBy("total_error", "t").limit(1)


_LAMS = [2, 4, 8, 16]


@query("SELECT lam::INTEGER AS lam, t::INTEGER AS t, round((2*lam-t+1) + (2*lam+1)/(2*lam-t+1) - 3, 6) AS bound FROM (SELECT unnest([2,4,8,16]) AS lam), range(33) r(t) WHERE t <= 2*lam")
def bound_greedy_t(spark, d):
    rows = spark.createDataFrame([(lam, t) for lam in _LAMS for t in range(2 * lam + 1)], "lam int, t int")
    return rows.withColumn("bound", F.round(measures.bound_greedy(F.col("lam"), F.col("t")), 6))


@query("SELECT lam::INTEGER AS lam, round(2*sqrt(2*lam+1)-3, 6) AS closed, round(min((2*lam-t+1) + (2*lam+1)/(2*lam-t+1) - 3), 6) AS whole_t FROM (SELECT unnest([2,4,8,16]) AS lam), range(33) r(t) WHERE t <= 2*lam GROUP BY lam")
def bound_dp(spark, d):
    rows = spark.createDataFrame([(lam, t) for lam in _LAMS for t in range(2 * lam + 1)], "lam int, t int")
    whole = rows.groupBy("lam").agg(F.min(measures.bound_greedy(F.col("lam"), F.col("t"))).alias("w"))
    return whole.select("lam", F.round(measures.bound_optimal(F.col("lam")), 6).alias("closed"), F.round("w", 6).alias("whole_t"))


@query(f"SELECT lam::INTEGER AS lam, round(2*sqrt(2*lam*(1-p)+p)-2, 6) AS bound, round(least(2*sqrt(2*lam*(1-p)+p)-2, 2*sqrt(2*lam+1)-3), 6) AS least_bound FROM (SELECT unnest([2,4,8,16]) AS lam), (SELECT exp(-3.0 * count(*) / {W}) AS p FROM ({TOK_KEYS}))")
def bound_dp_nz(spark, d):
    rows = counts(tok(spark, d)).agg(F.count("*").alias("m")).withColumn("lam", F.explode(F.array(*[F.lit(x) for x in _LAMS])))
    bound = measures.bound_optimal_nonzero(F.col("lam"), F.lit(3.0), F.col("m"), F.lit(W))
    return rows.select("lam", F.round(bound, 6).alias("bound"), F.round(F.least(bound, measures.bound_optimal(F.col("lam"))), 6).alias("least_bound"))


@query(f"SELECT lam::INTEGER AS lam, mu::INTEGER AS mu, ({W} * 32)::BIGINT AS original_bits, ((({W} + lam - 1) // lam + (1 << mu) - 1) * 32 + {W} * mu)::BIGINT AS compressed_bits FROM range(2, 11) a(lam), range(1, 5) b(mu)")
def memory_model(spark, d):
    rows = [(lam, mu, wire.original_bits(CM), wire.compressed_bits(CM, CompressSpec("ic", lam, mu))) for lam in range(2, 11) for mu in range(1, 5)]
    return spark.createDataFrame(rows, "lam int, mu int, original_bits long, compressed_bits long")


@query(f"SELECT budget::BIGINT AS budget, mu::INTEGER AS mu, min(lam)::INTEGER AS lam FROM (SELECT unnest([8192, 16384, 32768]) AS budget), range(1, 4) m(mu), range(1, {W + 1}) l(lam) WHERE (({W} + lam - 1) // lam + (1 << mu) - 1) * 32 + {W} * mu <= 8 * budget GROUP BY budget, mu")
def plan_budget(spark, d):
    rows = [(b, mu, wire.lam_for_budget(CM, b, mu)) for b in (8192, 16384, 32768) for mu in (1, 2, 3)]
    return spark.createDataFrame(rows, "budget long, mu int, lam int")


@query(f"SELECT mu::INTEGER AS mu, (14 + 4 * ({W // LAM} + (1 << mu) - 1) + {W} * mu // 8)::BIGINT AS n_bytes, true AS same FROM range(1, 5) m(mu)")
def wire_size(spark, d):
    """Bytes of the words' compressed sketch as it travels, and whether they give it back."""
    sketch, out = kept(_cm(spark, d)), None
    for mu in (1, 2, 3, 4):
        one = compress.packed(compress.compress(sketch, CM, CompressSpec("ic", LAM, mu, iters=2)))
        out = one if out is None else out.union(one)
    return out.select("mu", F.length("packed").cast("long").alias("n_bytes"), wire.gives_back("packed", "indicators", "reps", "w_o", "mu").alias("same"))


@query("SELECT * FROM (VALUES ('clusters', 9::BIGINT), ('max_fold', 384::BIGINT), ('sum_fold', 474::BIGINT)) t(method, total_error)")
def example_totals(spark, d):
    """Total errors of six counters in two groups, by method."""
    cells = spark.createDataFrame([(0, 6, 0), (1, 102, 1), (2, 8, 0), (3, 105, 1), (4, 7, 0), (5, 9, 0)], "pos int, val long, c int")
    group = F.floor(F.col("pos") / 3)
    error = lambda key, rep: cells.groupBy(key).agg((rep("val") * F.count("*") - F.sum("val")).alias("e")).agg(F.sum("e").alias("total_error"))
    out = None
    for name, rows in (("clusters", error("c", F.max)), ("max_fold", error(group, F.max)), ("sum_fold", error(group, F.sum))):
        one = rows.select(F.lit(name).alias("method"), "total_error")
        out = one if out is None else out.union(one)
    return out


@query("SELECT 7::BIGINT AS original, 11::BIGINT AS compressed")
def example_direct_query(spark, d):
    """Sixteen counters in four groups; positions 4, 7 and 12 belong to clusters 2, 2 and 5."""
    values = [27, 11, 19, 9, 8, 3, 20, 7, 21, 22, 18, 20, 13, 17, 16, 21]
    inds = [0, 1, 0, 1, 0, 0, 1, 0, 0, 0, 0, 0, 1, 1, 1, 0]
    cells = spark.createDataFrame([(i, v, i // 4 + 1 + b) for i, (v, b) in enumerate(zip(values, inds))], "pos int, val long, cluster int")
    reps = cells.groupBy("cluster").agg(F.max("val").alias("rep"))
    return cells.where("pos in (4, 7, 12)").join(reps, "cluster").agg(F.min("val").alias("original"), F.min("rep").alias("compressed"))


# SQL


def _sent(spark, d) -> DataFrame:
    """(packed): the words' compressed sketch as it travels."""
    return compress.packed(compress.compress(_cm(spark, d), CM, IC)).select("packed")


@query(IC_PARTS + "SELECT pos::INTEGER AS pos, ind, (g + ind)::INTEGER AS cluster_id, rep AS val FROM t2 JOIN r2 ON r2.cluster = g + ind")
def sql_udtf_cells(spark, d):
    register(spark)
    return spark.sql("SELECT c.* FROM {sent} s, LATERAL sketch_cells(s.packed) c", sent=_sent(spark, d))


@query(SQL["direct_cm"])
def sql_udf_query(spark, d):
    """sketch_value bound to a sketch, whose bytes the spec bounds: it is sent to each task once, and only positions go to it."""
    register(spark, bytes(_sent(spark, d).first()[0]))
    keys = counts(tok(spark, d)).select("key", "f", F.explode(F.array(*hashing.positions("key", CM))).alias("pos"))
    return spark.sql("SELECT key, f, min(sketch_value(pos)) AS est FROM {keys} GROUP BY key, f", keys=keys)


@query(f"SELECT device, pos, val::DOUBLE AS val FROM ({_DEV_SKETCH})")
def sql_udaf(spark, d):
    """sketch_of, an aggregate: the sketch of each device's keys, as it travels; and sketch_cells of it."""
    register(spark, spec=SMALL)
    keys = assign_device(streams.five_tuples(spark, d))
    places = keys.select("device", F.array(*hashing.positions("key", SMALL)).alias("at"))
    return spark.sql("SELECT device, pos, val FROM (SELECT device, sketch_of(at) AS packed FROM {places} GROUP BY device) s, LATERAL sketch_cells(s.packed) c WHERE val > 0", places=places)


@query(f"SELECT c.cluster AS cluster_id, c.members, c.counters, r.rep FROM (SELECT cluster, count(*)::BIGINT AS members, sum(val)::BIGINT AS counters FROM (SELECT g + ind AS cluster, val FROM ic_cells) GROUP BY 1) c JOIN ic_reps r USING (cluster)".replace("ic_cells", f"({IC_PARTS} SELECT * FROM t2)").replace("ic_reps", f"({IC_PARTS} SELECT * FROM r2)").replace("c.cluster AS", "c.cluster::INTEGER AS"))
def sql_views(spark, d):
    """The views sketch_long and clustered_long, joined in SQL."""
    _cm(spark, d).createOrReplaceTempView("sketch_long")
    compress.compressed_cells(_cm(spark, d), CM, IC).createOrReplaceTempView("clustered_long")
    return spark.sql("SELECT cluster_id, count(*) AS members, sum(coalesce(s.val, 0)) AS counters, max(c.val) AS rep FROM clustered_long c LEFT JOIN sketch_long s USING (pos) GROUP BY cluster_id")
