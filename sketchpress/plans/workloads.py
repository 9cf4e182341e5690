"""The experiments, re-expressed on the tables: one row for each method and parameter, with its errors.

held says what a sweep keeps the same: the size of the sketch that is compressed (original), or the bytes that are sent
(bytes), to which the width is then fitted. Each query reads its stream once. Those with SQL are smaller runs of the
same functions, with the iterative method stopped after two rounds.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchpress.functions.keys import assign_device, key_of
from sketchpress.operators import measures, sketches, wire
from sketchpress.operators.compress import trace
from sketchpress.operators.evaluate import Try, evaluate
from sketchpress.plans import sql
from sketchpress.plans.core import query
from sketchpress.sources import streams
from sketchpress.sources.shared import kept
from sketchpress.spec import CompressSpec, SketchSpec

#: Methods with their indicator bits.
OURS = [("dp", 1), ("ic", 1), ("ic", 2), ("ic", 3), ("ic", 4)]
BEST = [("dp", 1), ("ic", 3)]
FOLDS = [("max_fold", 0), ("sum_fold", 0)]
LAMS = (2, 4, 6, 8, 10)
WIDE = 1 << 17


def same_size(width: int, lams: tuple[int, ...], methods: list[tuple[str, int]], ignore_zero: bool = False) -> list[Try]:
    """Every method at every ratio, on one sketch; and the sketch itself."""
    return [Try("none", width), *[Try(m, width, lam, mu, ignore_zero=ignore_zero) for lam in lams for m, mu in methods]]


def same_bytes(budget: int, lams: tuple[int, ...], methods: list[tuple[str, int]], ignore_zero: bool = False) -> list[Try]:
    """Every method at every ratio, on the widest sketch whose compressed form fits the bytes; and a small one that does as it is."""
    wide = lambda m, lam, mu: budget // 4 * lam if m.endswith("fold") else wire.width_for_budget(budget, lam, mu)
    return [Try("none", budget // 4, held="bytes"), *[Try(m, wide(m, lam, mu), lam, mu, ignore_zero=ignore_zero, held="bytes") for lam in lams for m, mu in methods]]


def fold_at_bytes(width: int, lam: int) -> list[Try]:
    """The folds of a sketch that take as many bytes as ours at ratio lam."""
    lams = {wire.fold_for_bytes(SketchSpec("cm", width), CompressSpec(m, lam, mu)) for m, mu in BEST}
    return [Try(m, width, n, held="bytes") for n in sorted(lams) for m, _ in FOLDS]


def _tok(spark, d) -> DataFrame:
    return streams.tokens(spark, d).select(F.col("token").alias("key"))


def _items(spark, d) -> DataFrame:
    return streams.five_tuples(spark, d).select("key")


def _events(spark, d) -> DataFrame:
    return streams.event_keys(spark, d).select("key")


# ratio, bits and rounds


@query()
def accuracy_by_ratio(spark, d):
    """The original sketch's size held, lam from 2 to 10, one to four bits."""
    return evaluate(_tok(spark, d), "cm", same_size(WIDE, LAMS, OURS))


@query()
def accuracy_by_ratio_count(spark, d):
    return evaluate(_tok(spark, d), "count", same_size(WIDE, LAMS, OURS[1:] + FOLDS[1:]))


@query()
def accuracy_by_local_memory(spark, d):
    """The bytes sent held, the original sketch as wide as lam then allows."""
    return evaluate(_tok(spark, d), "cm", same_bytes(WIDE // 2, LAMS, OURS))


@query()
def accuracy_by_local_memory_count(spark, d):
    return evaluate(_tok(spark, d), "count", same_bytes(WIDE // 2, LAMS, OURS[1:] + FOLDS[1:]))


@query()
def accuracy_by_iterations(spark, d):
    """Error after each round, for 1 to 4 bits, cm and count."""
    counted, out = kept(sketches.key_counts(_tok(spark, d))), None
    for kind in ("cm", "count"):
        spec = SketchSpec(kind, WIDE)
        sketch = kept(sketches.build(counted, spec, weight=F.col("f")))
        for mu in (1, 2, 3, 4):
            one = trace(sketch, spec, CompressSpec("ic", 8, mu)).select(F.lit(kind).alias("kind"), F.lit(mu).alias("mu"), "*")
            out = one if out is None else out.union(one)
    return out


# one stream


def _single(stream: DataFrame, width: int) -> DataFrame:
    tries = same_size(width, LAMS, BEST + FOLDS) + same_bytes(width // 2, LAMS, BEST + FOLDS) + fold_at_bytes(width, 8)
    return evaluate(stream, "cm", tries)


@query()
def single_stream(spark, d):
    """Ours against the folds, both sweeps, and the folds at our bytes."""
    return _single(_tok(spark, d), WIDE)


@query()
def single_stream_items(spark, d):
    return _single(_items(spark, d), 1 << 15)


@query()
def single_stream_events(spark, d):
    return _single(_events(spark, d), 1 << 13)


# eight devices


def _triples(spark, d) -> DataFrame:
    return assign_device(streams.tokens(spark, d).select(key_of("token", "lang", "source").alias("key"), "token"))


def _exact(stream: DataFrame, budgets: tuple[int, ...], kind: str = "cm", **more) -> DataFrame:
    """Each device's sketch asked for its own keys, at several sizes sent; zeros ignored, as keys ask only where they were put in."""
    tries = [t for b in budgets for t in same_bytes(b, (8,), BEST + FOLDS, ignore_zero=True) + same_size(b, (8,), BEST + FOLDS, ignore_zero=True)]
    return evaluate(stream, kind, tries, ["device"], **more)


def _partial(stream: DataFrame, budgets: tuple[int, ...]) -> DataFrame:
    """Keys by their first attribute: every device's sketch is asked, and the answers add up. Zeros are kept."""
    tries = [t for b in budgets for t in same_bytes(b, (8,), BEST + FOLDS) + same_size(b, (8,), BEST + FOLDS)]
    return evaluate(stream, "cm", tries, over="device")


@query()
def devices_exact_key(spark, d):
    return _exact(_triples(spark, d).select("device", "key"), (1 << 13, 1 << 14, 1 << 15))


@query()
def devices_exact_key_items(spark, d):
    return _exact(assign_device(_items(spark, d)), (1 << 10, 1 << 11, 1 << 12))


@query()
def devices_exact_key_events(spark, d):
    return _exact(assign_device(_events(spark, d)), (1 << 9, 1 << 10, 1 << 11))


@query()
def devices_partial_key(spark, d):
    """Words whatever their language and source."""
    return _partial(_triples(spark, d).select("device", F.col("token").alias("key")), (1 << 13, 1 << 14, 1 << 15))


@query()
def devices_partial_key_items(spark, d):
    """Suppliers, whatever else."""
    return _partial(assign_device(streams.five_tuples(spark, d)).select("device", F.col("first_key").alias("key")), (1 << 8, 1 << 9, 1 << 10))


@query()
def devices_partial_key_events(spark, d):
    """Users, whatever else."""
    return _partial(assign_device(streams.event_keys(spark, d)).select("device", F.col("first_key").alias("key")), (1 << 8, 1 << 9, 1 << 10))


@query()
def zeros_kept_or_ignored(spark, d):
    """Keys put in and keys never put in, with zeros kept and ignored."""
    stream = _tok(spark, d)
    words = spark.read.parquet(f"{d}/conversations.parquet").select(F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("key")).where("key <> ''").distinct()
    counted = kept(sketches.key_counts(stream))
    absent = words.join(counted, "key", "left_anti").withColumn("f", F.lit(0).cast("long"))
    out = None
    for ignore in (False, True):
        for name, asked in (("present", None), ("absent", absent)):
            tries = [Try(m, WIDE, 8, mu, ignore_zero=ignore) for m, mu in BEST]
            one = evaluate(counted.select("key", F.explode(F.array_repeat(F.lit(1), F.col("f").cast("int")))).select("key"), "cm", tries, asked=asked)
            one = one.select(F.lit(ignore).alias("ignore_zero"), F.lit(name).alias("keys"), "*")
            out = one if out is None else out.union(one)
    return out


# conservative sketches


def _ordered(spark, d) -> DataFrame:
    return assign_device(streams.event_keys(spark, d).select("key", "ts", "event_id"))


@query()
def conservative_accuracy(spark, d):
    """Conservative sketches of all events: ratios and bits at one original size, and at one size sent."""
    tries = same_size(1 << 13, LAMS, OURS + FOLDS) + same_bytes(1 << 12, LAMS, OURS + FOLDS)
    return evaluate(_ordered(spark, d).drop("device"), "cu", tries, order=("ts", "event_id"))


@query()
def conservative_devices(spark, d):
    return _exact(_ordered(spark, d), (1 << 9, 1 << 10), "cu", order=("ts", "event_id"))


# other streams, and the bounds


@query()
def other_streams(spark, d):
    """Line items, events, pages, customers and two Zipf streams at one size sent, lam = 8."""
    sets = {
        "line_items": (_items(spark, d), 15), "events": (_events(spark, d), 14), "page_words": (streams.page_words(spark, d), 15),
        "customers": (streams.customer_keys(spark, d), 11), "zipf_0.3": (streams.zipf_keys(spark, d, 0.3), 12), "zipf_2.1": (streams.zipf_keys(spark, d, 2.1), 12),
    }
    out = None
    for name, (stream, bits) in sets.items():
        tries = same_bytes(1 << bits - 1, (8,), BEST + FOLDS) + same_size(1 << bits, (8,), BEST + FOLDS)
        one = evaluate(stream, "cm", tries).select(F.lit(name).alias("stream"), "*")
        out = one if out is None else out.union(one)
    return out


@query()
def bounds_and_errors(spark, d):
    """The optimum's error over three seeds, in units of d times the stream, beside its two bounds; of words and a Zipf stream."""
    out, width = None, {"words": WIDE, "zipf_2.1": 1 << 12}
    for name, stream in (("words", _tok(spark, d)), ("zipf_2.1", streams.zipf_keys(spark, d, 2.1))):
        counted = kept(sketches.key_counts(stream))
        size = counted.agg((F.sum("f") * 3).alias("dn"), F.count("*").alias("m"))
        again = counted.select("key", F.explode(F.array_repeat(F.lit(1), F.col("f").cast("int")))).select("key")
        for seed in (0, 1, 2):
            rows = evaluate(again, "cm", [Try("dp", width[name], lam, 1) for lam in (2, 4, 8, 16)], seed=seed).crossJoin(size)
            nonzero = measures.bound_optimal_nonzero(F.col("lam"), F.lit(3.0), F.col("m"), F.lit(width[name]))
            one = rows.select(F.lit(name).alias("stream"), F.lit(seed).alias("seed"), "lam", (F.col("comp_error") / F.col("dn")).alias("error"), measures.bound_optimal(F.col("lam")).alias("bound"), F.least(nonzero, measures.bound_optimal(F.col("lam"))).alias("bound_nonzero"))
            out = one if out is None else out.union(one)
    return out


# smaller runs, held against SQL


def _small(width: int, lams: tuple[int, ...], kind: str = "cm", ignore_zero: bool = False) -> list[Try]:
    methods = [("dp", 1), ("ic", 1), ("ic", 3), *FOLDS] if kind == "cm" else FOLDS[1:]
    return [replace(t, iters=2) for t in same_size(width, lams, methods, ignore_zero) + same_bytes(width, lams[-1:], methods, ignore_zero)]


_KEYS = f"SELECT 0 AS grp, key, f FROM ({sql.counts(sql.TOK)})"
_SMALL, _SMALL_COUNT = _small(1 << 12, (4, 8)), _small(1 << 12, (8,), "count")


@query(sql.evaluated(_KEYS, _SMALL))
def small_single_stream(spark, d):
    return evaluate(_tok(spark, d), "cm", _SMALL)


@query(sql.evaluated(_KEYS, _SMALL_COUNT, "count"))
def small_single_stream_count(spark, d):
    return evaluate(_tok(spark, d), "count", _SMALL_COUNT)


_DEVICE = "(('0x' || substr(md5('d' || chr(31) || key), 1, 8))::BIGINT % 8)::INTEGER"
_FIVE = f"SELECT key, first_key, {_DEVICE} AS grp FROM ({streams.FIVE_SQL})"
_EXACT, _PARTIAL = _small(1 << 9, (8,), ignore_zero=True), _small(1 << 8, (8,))


@query(sql.evaluated(f"SELECT grp, key, count(*)::BIGINT AS f FROM ({_FIVE}) GROUP BY ALL", _EXACT, by="device"))
def small_devices_exact_key(spark, d):
    return evaluate(assign_device(_items(spark, d)), "cm", _EXACT, ["device"])


@query(sql.evaluated(f"SELECT grp, first_key AS key, count(*)::BIGINT AS f FROM ({_FIVE}) GROUP BY ALL", _PARTIAL, adding=True))
def small_devices_partial_key(spark, d):
    return evaluate(assign_device(streams.five_tuples(spark, d)).select("device", F.col("first_key").alias("key")), "cm", _PARTIAL, over="device")


_ZIPF = _small(1 << 10, (8,))


@query(sql.evaluated(f"SELECT 0 AS grp, key, count(*)::BIGINT AS f FROM ({streams.zipf_sql(2.1)}) GROUP BY key", _ZIPF))
def small_zipf_stream(spark, d):
    return evaluate(streams.zipf_keys(spark, d, 2.1), "cm", _ZIPF)


_ABSENT = r"""SELECT DISTINCT key, 0::BIGINT AS f FROM (SELECT unnest(string_split_regex(lower(text), '[^\p{L}]+')) AS key FROM conversations) WHERE key <> '' AND key NOT IN (SELECT key FROM (""" + sql.TOK + "))"
_ASKED = [Try("dp", 1 << 12, 8, 1), Try("dp", 1 << 12, 8, 1, ignore_zero=True, held="zeros ignored"), Try("ic", 1 << 12, 8, 3, iters=2)]


@query(sql.evaluated(_KEYS, _ASKED, asked=_ABSENT))
def small_absent_keys(spark, d):
    """Keys never put in, asked of compressed sketches with zeros kept and ignored."""
    stream = _tok(spark, d)
    words = spark.read.parquet(f"{d}/conversations.parquet").select(F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("key")).where("key <> ''").distinct()
    return evaluate(stream, "cm", _ASKED, asked=words.join(stream.distinct(), "key", "left_anti").withColumn("f", F.lit(0).cast("long")))


@query(f"""SELECT m.are / o.are AS against_max_fold, s.are / o.are AS against_sum_fold FROM (SELECT are FROM ({sql.evaluated(_KEYS, _SMALL)}) WHERE method = 'ic' AND mu = 3 AND lam = 8 AND held = 'original') o,
  (SELECT are FROM ({sql.evaluated(_KEYS, _SMALL)}) WHERE method = 'max_fold' AND lam = 8 AND held = 'original') m, (SELECT are FROM ({sql.evaluated(_KEYS, _SMALL)}) WHERE method = 'sum_fold' AND lam = 8 AND held = 'original') s""")
def improvement_over_folds(spark, d):
    """How many times our relative error those of the folds are."""
    rows = evaluate(_tok(spark, d), "cm", _SMALL).where("lam = 8 and held = 'original'")
    at = lambda m, mu: F.max(F.when((F.col("method") == m) & (F.col("mu") == mu), F.col("are")))
    return rows.agg((at("max_fold", 0) / at("ic", 3)).alias("against_max_fold"), (at("sum_fold", 0) / at("ic", 3)).alias("against_sum_fold"))


@query(f"SELECT key, count(*)::BIGINT AS f FROM ({streams.zipf_sql(2.1)}) GROUP BY key")
def zipf_counts(spark, d):
    return sketches.key_counts(streams.zipf_keys(spark, d, 2.1))


@query(f"SELECT key, count(*)::BIGINT AS f FROM ({streams.PAGE_SQL}) GROUP BY key")
def page_word_counts(spark, d):
    return sketches.key_counts(streams.page_words(spark, d))
