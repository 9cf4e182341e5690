"""Mixing sources to target weights by weighted sampling without replacement.

Each document draws an exponential key whose rate is its quality weight; within a source, documents are taken in the
order of their keys until the source's token budget is spent (Efraimidis-Spirakis sampling). A budget of more than all
tokens of a source first takes every document so many whole times.

The prefix sum of a source never sorts it: integer keys are split into digits, token sums by digit show which digit
the budget ends in, and only the documents of that digit go on to the next. The last digit leaves a handful.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sketchpress.llm.slots import in_slots, read_slots, write_slots
from sketchpress.llm.store import ROWS, dropped, fresh, kept, without

#: Keys are in units of 2 ** -KEY_BITS; the documents of a boundary are told apart by SHIFTS of them.
KEY_BITS = 40
SHIFTS = (30, 10)
_NO_ID = -(2**63)
_WIDE = "decimal(38,0)"


def word_count(text: Column) -> Column:
    """Words between blanks; 0 for a null text."""
    return F.size(F.array_remove(F.split(F.coalesce(text, F.lit("")), "[ \\t\\r\\n]+"), ""))


def sampling_key(doc_id: Column, weight: Column, seed: int) -> Column:
    """An exponential draw of rate weight as an integer; the draw depends on doc_id and seed alone."""
    hexed = F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("")))), 1, 13)
    uniform = (F.conv(hexed, 16, 10).cast("double") + 0.5) / F.lit(float(2**52))
    return F.floor(-F.log(uniform) / weight * F.lit(float(2**KEY_BITS))).cast("long")


def _rooted(tokens: Column) -> Column:
    return F.ceil(F.sqrt(tokens)).cast("long")


def source_plan(rows: DataFrame, budget: int | None = None, weight_of: dict[str, int] | None = None) -> DataFrame:
    """(source, total, budget, epochs, rest) for rows (source, tokens).

    Sources share the budget by their whole-number weights: those of weight_of (others get none), or else the root of
    their tokens. Without a budget it is the least at which every weighted source is taken whole at least once.
    """
    totals = rows.groupBy("source").agg(F.sum("tokens").cast("long").alias("total")).where("total > 0")
    if weight_of is None:
        weighted = totals.withColumn("weight", _rooted(F.col("total")))
    else:
        given = rows.sparkSession.createDataFrame(sorted(weight_of.items()), "name string, weight long")
        weighted = totals.join(given, totals["source"] == given["name"]).where("weight > 0").drop("name")
    weighted = kept(weighted)
    sums = weighted.agg(F.sum("weight").cast(_WIDE).alias("all_weight"))
    weighted = weighted.crossJoin(F.broadcast(sums))  # a single row
    if budget is None:
        whole = "(cast(total as decimal(20,0)) * all_weight + weight - 1) div weight"
        weighted = weighted.crossJoin(F.broadcast(weighted.agg(F.max(F.expr(whole)).alias("all_budget"))))
    else:
        weighted = weighted.withColumn("all_budget", F.lit(budget).cast("long"))
    weighted = weighted.withColumn("budget", F.expr("cast(all_budget as decimal(20,0)) * cast(weight as decimal(18,0)) div all_weight").cast("long"))
    return weighted.select("source", "total", "budget", F.expr("budget div total").alias("epochs"), F.expr("budget % total").alias("rest"))


def _same_source(a: DataFrame, b: DataFrame) -> Column:
    return a["source"].eqNullSafe(b["source_"])


def _named(plan: DataFrame, *columns: str) -> DataFrame:
    return plan.select(F.col("source").alias("source_"), *columns)


def _with_limits(rows: DataFrame, plan: DataFrame) -> DataFrame:
    """plan with digit, the digits of the keys in which the rest of the budget ends, and last, the last (key, id) of
    that digit that it pays for, null for none. Rows of equal key and id are taken together or not at all."""
    plan, current = plan.withColumn("spent", F.lit(0).cast("long")), rows
    for shift in SHIFTS:
        sums = current.groupBy("source", F.shiftright("key", shift).alias("digit")).agg(F.sum("tokens").alias("tokens"))
        running = sums.withColumn("upto", F.sum("tokens").over(Window.partitionBy("source").orderBy("digit")))
        bound = _named(plan, "spent", "rest")
        over = running.join(bound, _same_source(running, bound)).where("upto + spent > rest").groupBy("source")
        ends = over.agg(F.min("digit").alias("digit"), F.min_by(F.expr("upto - tokens + spent"), "digit").alias("spent"))
        ends = _named(ends, "digit", "spent")
        plan = plan.select("source", "budget", "epochs", "rest")
        plan = kept(plan.join(ends, _same_source(plan, ends)).drop("source_"))
        bound = _named(plan, "digit")
        current = current.join(bound, _same_source(current, bound) & (F.shiftright("key", shift) == F.col("digit"))).drop("source_", "digit")
    running = current.withColumn("upto", F.sum("tokens").over(Window.partitionBy("source").orderBy("key", "id")))
    bound = _named(plan, "spent", "rest")
    paid = running.join(bound, _same_source(running, bound)).where("upto + spent <= rest").groupBy("source")
    last = _named(paid.agg(F.max(F.struct("key", "id")).alias("last")), "last")
    return plan.join(last, _same_source(plan, last), "left").drop("source_")


def _drawn(docs: DataFrame, weight: Column | None, tokens: Column | None, seed: int, names: list[str]) -> DataFrame:
    """docs with columns of these names: words, sampling key and id. Null or non-positive weights count as the least."""
    n, key, id_ = names
    counted = docs.withColumn(n, F.coalesce((word_count(F.col("text")) if tokens is None else tokens).cast("long"), F.lit(0)))
    weight = F.col(n) / (F.col(n) + 50) if weight is None else weight
    safe = F.greatest(F.coalesce(weight.cast("double"), F.lit(0.0)), F.lit(0.01))
    return counted.withColumn(key, sampling_key(F.col("doc_id"), safe, seed)).withColumn(id_, F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)))


def copies(docs: DataFrame, budget: int | None = None, weight_of: dict[str, int] | None = None, weight: Column | None = None, seed: int = 0, tokens: Column | None = None) -> DataFrame:
    """docs with _tokens and _copies: how often each document is taken, at least once; the others are left out.

    A null source is a source of its own. Documents without words are never taken. Rows that share doc_id and key are
    taken together; those whose doc_id is null share one draw. budget, weight_of: see source_plan. weight: a document's
    quality weight, by default rising with its length towards 1. tokens: how many each document has, by default its
    words. Input columns _tokens and _copies are replaced, others stay as they are, whatever their names. No documents
    give no rows.
    """
    names = fresh(docs, "n", "key", "id", "plan", "of")
    n, key, id_, planned, of = names
    rows = _drawn(docs, weight, tokens, seed, names[:3]).where(F.col(n) > 0)
    narrow = kept(rows.select("source", F.col(id_).alias("id"), F.col(key).alias("key"), F.col(n).alias("tokens")))
    plan = kept(_with_limits(narrow, kept(source_plan(narrow, budget, weight_of))))
    dropped(narrow)
    bound = plan.select(F.col("source").alias(of), F.struct("epochs", "digit", "last").alias(planned))
    joined = rows.join(bound, rows["source"].eqNullSafe(bound[of]))
    found = F.col(f"{planned}.epochs") + _once_more(F.col(key), F.col(id_), F.col(planned)).cast("long")
    others = without(docs, ["_tokens", "_copies"]).columns
    return joined.select(*[rows[f"`{c}`"] for c in others], F.col(n).alias("_tokens"), found.alias("_copies")).where("_copies > 0")


def _once_more(key: Column, id_: Column, plan: Column) -> Column:
    """Whether the rest of its source's budget pays for a row."""
    digit, at = F.shiftright(key, SHIFTS[-1]), F.struct(key.alias("key"), id_.alias("id"))
    return F.coalesce((digit < plan["digit"]) | ((digit == plan["digit"]) & F.coalesce(at <= plan["last"], F.lit(False))), F.lit(False))


def _answered(yes: str, no: str, unclear: bool):
    """Rows whose hash is in one of two sets of slots, with whether that is the first; with unclear, the rows in both."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, second = read_slots(yes), read_slots(no)
        for whole in batches:
            hashes = whole.column("hashed").to_numpy()
            a, b = in_slots(first, hashes), in_slots(second, hashes)
            some = a & b if unclear else a ^ b
            for at in range(0, len(some), ROWS):
                part = slice(at, at + ROWS)
                if some[part].any():
                    found = whole.slice(at, ROWS).filter(pa.array(some[part]))
                    yield pa.RecordBatch.from_arrays([*found.columns, pa.array(a[part][some[part]])], names=[*found.schema.names, "more"])

    return run


def _with_answers(rows: DataFrame, yes: str, no: str, unclear: bool) -> DataFrame:
    return rows.mapInArrow(_answered(yes, no, unclear), T.StructType([*rows.schema.fields, T.StructField("more", T.BooleanType())]))


def mix(docs: DataFrame, budget: int | None = None, weight_of: dict[str, int] | None = None, weight: Column | None = None, seed: int = 0, tokens: Column | None = None, weights: DataFrame | None = None) -> DataFrame:
    """docs with every taken document as many times as copies() says, in the columns of docs.

    weights: (doc_id, weight), a row for each doc_id at most; where it has one, that goes before weight.

    Texts are joined with next to nothing: whether the rest of a budget pays for a document is found without its text
    and noted in two sets of slots, of those that it pays for and of the others. Only texts whose slot is in both are
    joined with the answers, one in ten at 15 million documents.
    """
    n = F.coalesce((word_count(F.col("text")) if tokens is None else tokens).cast("long"), F.lit(0))
    own = F.greatest(F.coalesce((n / (n + 50) if weight is None else weight).cast("double"), F.lit(0.0)), F.lit(0.01))
    counted = docs.select("doc_id", "source", own.alias("own"), n.alias("n")).where("n > 0").withColumn("weight", F.col("own"))
    if weights is not None:
        given = weights.select(F.col("doc_id").alias("of"), F.col("weight").alias("given"))
        counted = counted.join(given, counted["doc_id"] == given["of"], "left").withColumn("weight", F.coalesce("given", "own"))
    drawn = _drawn(counted, F.col("weight"), F.col("n"), seed, ["tokens", "key", "id"])
    narrow = kept(drawn.select("source", "doc_id", "own", "id", "key", "tokens"))
    plan = kept(_with_limits(narrow, kept(source_plan(narrow, budget, weight_of))))
    bound = _named(plan, F.struct("epochs", "digit", "last").alias("plan"))
    hashed = F.xxhash64("source", "doc_id", "own").alias("hashed")
    once_more = _once_more(F.col("key"), F.col("id"), F.col("plan")).alias("once_more")
    answers = kept(narrow.join(bound, _same_source(narrow, bound)).select("source", "doc_id", "own", hashed, once_more))
    dropped(narrow)
    yes, no = (write_slots(answers.where(x), F.col("hashed")) for x in ("once_more", "not once_more"))
    known = _with_answers(answers, yes, no, True).select("source", "doc_id", "own", "once_more").distinct()
    known = known.toDF("source_", "doc_id_", "own_", "once_more")

    worded = F.col("text").rlike("[^ \\t\\r\\n]") if tokens is None else n > 0  # the former is n > 0, found sooner
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    rows = docs.where(worded).select(row, "source", "doc_id", own.alias("own")).withColumn("hashed", hashed)
    epochs = _named(plan, "epochs")
    rows = rows.join(epochs, _same_source(rows, epochs)).drop("source_")
    clear, unclear = (_with_answers(rows, yes, no, x) for x in (False, True))
    same = [unclear[c].eqNullSafe(known[f"{c}_"]) for c in ("source", "doc_id", "own")]
    taken = clear.select("row", "epochs", "more").union(unclear.join(known, same).select("row", "epochs", "once_more"))
    times = taken.select("row", (F.col("epochs") + F.col("more").cast("long")).alias("times")).where("times > 0")
    repeated = times.select("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("times"))))
    return repeated.select(*[F.col(f"row.`{c}`") for c in docs.columns])
