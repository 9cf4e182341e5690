"""Quality rules from how often a line occurs across the documents of a host.

Lines are compared by a 128-bit hash of their normalised form. A line above the host's limit goes from every document
of the host; a document that loses too much goes as a whole.
"""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sketchpress.llm.store import append_columns, dropped, fresh, kept, without

#: Frequent lines are sent to every task while they number at most this (16 bytes each); beyond it they are joined.
MAX_SENT = 1 << 20


@dataclass(frozen=True)
class LineLimits:
    """A line is frequent in a host if over least_documents of its documents hold it, and over one in `one_in`."""

    least_documents: int = 10
    one_in: int = 50
    #: Lines of fewer characters, once normalised, are never frequent.
    least_chars: int = 10
    #: A document is rejected where under this many in a hundred of its lines' characters are left.
    least_percent_left: int = 30


def normalised(line: Column) -> Column:
    """Lower case, digits as 0, runs of blanks as one, none at the ends."""
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(line), "[0-9]", "0"), "[ \\t\\r]+", " "))


def _hashed_lines(docs: DataFrame, limits: LineLimits, lines: str = "_lines", hashes: str = "_hashes") -> DataFrame:
    """docs with its lines, and their hashes: for each line its md5, or null where it is too short to count."""
    split = docs.withColumn(lines, F.split(F.coalesce("text", F.lit("")), "\n"))

    def hashed(line: Column) -> Column:
        normal = normalised(line)
        return F.when(F.length(normal) >= limits.least_chars, F.unhex(F.md5(normal)))

    return split.withColumn(hashes, F.transform(lines, hashed))


def frequent_lines(docs: DataFrame, limits: LineLimits = LineLimits()) -> DataFrame:
    """(source, hash, documents) of the frequent lines. Documents are told apart by doc_id; those without one don't count."""
    named = docs.where("doc_id is not null").select("doc_id", "source", "text")
    lines = _hashed_lines(named, limits).select("doc_id", "source", F.explode(F.array_distinct("_hashes")).alias("hash")).where("hash is not null")
    counts = lines.distinct().groupBy("source", "hash").agg(F.count("*").alias("documents")).where(F.col("documents") > limits.least_documents)
    sizes = named.select("doc_id", "source").distinct().groupBy("source").agg(F.count("*").alias("of"))
    sizes = kept(sizes.withColumnRenamed("source", "source_"))
    joined = counts.join(sizes, counts["source"].eqNullSafe(sizes["source_"]))
    return joined.where(F.col("documents") * limits.one_in > F.col("of")).select("source", "hash", "documents")


_ADDED = ["kept_text", "n_lines", "n_removed", "keep"]


def clean(docs: DataFrame, limits: LineLimits = LineLimits(), max_sent: int = MAX_SENT) -> DataFrame:
    """docs with kept_text (the lines that aren't frequent), n_lines, n_removed and keep; such input columns are replaced.

    keep is false for null and blank texts, for those no line of which is left, and for depleted ones. A null text
    gives a null kept_text and no lines. A null source is a host of its own. Repeated rows are treated alike; rows that
    share a doc_id are one document of their host. Other columns stay as they are, whatever their names; no documents
    give no rows. However the frequent lines get to the documents, the rows are the same.
    """
    docs = without(docs, _ADDED)
    frequent = kept(frequent_lines(docs, limits))
    if frequent.count() > max_sent:
        return _clean_by_join(docs, frequent, limits)
    found: dict[str | None, set[bytes]] = {}
    for source, lines in frequent.groupBy("source").agg(F.collect_list("hash")).collect():
        found[source] = set(map(bytes, lines))
    dropped(frequent)
    return _clean_by_broadcast(docs, found, limits)


def _finish(docs: DataFrame, out: DataFrame, lines: str, left: str, limits: LineLimits) -> DataFrame:
    """The columns of docs and those added; lines and left name the arrays of all lines and of those that stay."""
    chars = lambda c: F.aggregate(F.col(c), F.lit(0), lambda total, line: total + F.length(line))
    enough = chars(left) * 100 >= chars(lines) * limits.least_percent_left
    keep = F.col("text").isNotNull() & (F.trim(F.array_join(left, "")) != "") & enough
    count = lambda n: F.when(F.col("text").isNull(), 0).otherwise(n).cast("int")
    return out.select(
        *[F.col(f"`{c}`") for c in docs.columns],
        F.when(F.col("text").isNotNull(), F.array_join(left, "\n")).alias("kept_text"),
        count(F.size(lines)).alias("n_lines"), count(F.size(lines) - F.size(left)).alias("n_removed"), F.coalesce(keep, F.lit(False)).alias("keep"),
    )


def _clean_by_broadcast(docs: DataFrame, found: dict[str | None, set[bytes]], limits: LineLimits) -> DataFrame:
    sent = docs.sparkSession.sparkContext.broadcast(found)
    lines, hashes, left = fresh(docs, "_lines", "_hashes", "_left")

    def make():
        by_source = sent.value

        def compute(batch: pa.RecordBatch) -> list[pa.Array]:
            out = []
            for source, each, hashed in zip(*(batch.column(c).to_pylist() for c in ("source", lines, hashes))):
                bad = by_source.get(source)
                out.append([x for x, h in zip(each, hashed) if h not in bad] if bad else each)
            return [pa.array(out, pa.list_(pa.string()))]

        return compute

    rows = append_columns(_hashed_lines(docs, limits, lines, hashes), [T.StructField(left, T.ArrayType(T.StringType()))], make)
    return _finish(docs, rows, lines, left, limits)


def _clean_by_join(docs: DataFrame, frequent: DataFrame, limits: LineLimits) -> DataFrame:
    """The frequent lines of each document gather at its doc_id, source and text, and filter its lines there."""
    lines, hashes, left, key, bad = fresh(docs, "_lines", "_hashes", "_left", "_key", "_bad")
    content = [F.coalesce(F.col(c).cast("string"), F.lit("\x00")) for c in ("doc_id", "source", "text")]
    rows = _hashed_lines(docs, limits, lines, hashes).withColumn(key, F.md5(F.concat_ws("\x1f", *content)))
    each = rows.select(F.col(key).alias("k"), "source", F.explode(F.array_distinct(hashes)).alias("hash")).where("hash is not null").distinct()
    named = frequent.select(F.col("source").alias("source_"), F.col("hash").alias("hash_"))
    gone = each.join(named, (F.col("hash") == F.col("hash_")) & F.col("source").eqNullSafe(F.col("source_"))).groupBy(F.col("k").alias(key)).agg(F.collect_list("hash").alias(bad))
    joined = rows.join(gone, key, "left")
    pairs = F.filter(F.arrays_zip(F.col(lines).alias("line"), F.col(hashes).alias("hash")), lambda p: ~F.coalesce(F.array_contains(F.col(bad), p["hash"]), F.lit(False)))
    stay = F.when(F.col(bad).isNull(), F.col(lines)).otherwise(F.transform(pairs, lambda p: p["line"]))
    return _finish(docs, joined.withColumn(left, stay), lines, left, limits)
