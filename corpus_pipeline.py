"""From documents to token ids: quality, near duplicates, repeated passages, source mix, encoding.

Each stage works on all rows that the one before it kept, and its decisions take effect. All but the last return the
columns of documents, whatever others those have, as they are. Between stages the rows are written to the shared folder
and read again. Null and empty texts go at the first stage, as do wordless ones; null doc_ids are never duplicates and
stay; rows that share doc_id and text are one document from the second stage on; texts of any length count whole; no
documents give no rows.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchpress.llm import golay_simhash, lexicon_bpe, quality_neighbours, repeated_windows, source_mixing
from sketchpress.llm.store import dropped, fresh, kept

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that their labelled neighbours don't reject and that aren't toxic; the model is fitted on labelled rows of docs.

    Without labels all documents with a word stay.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    own = dict(zip(docs.columns, fresh(docs, *[c if c in ("doc_id", "text") else f"own_{c}" for c in docs.columns])))
    own |= {"doc_id": "doc_id", "text": "text"}
    renamed = docs.select(*[F.col(f"`{c}`").alias(n) for c, n in own.items()])
    judged = quality_neighbours.classify(renamed, quality_neighbours.fit(docs, labels))
    return judged.where("keep").select(*[F.col(f"`{n}`").alias(c) for c, n in own.items()])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return golay_simhash.drop_near_duplicates(docs)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts whose repeated passages of 50 words and more stand only where they occur first."""
    return repeated_windows.cut_repeats(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources weighing by the roots of their tokens, at the least budget that leaves no document out.

    Which documents of a source are repeated follows the labels' quality, unlabelled ones lying between, as in op6.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    judged = labels.groupBy("doc_id").agg(F.min("quality").alias("quality"))
    weight = F.when(F.col("quality") == 1, 1.0).when(F.col("quality") == 0, 0.25).otherwise(0.5)
    return source_mixing.mix(docs, weight=F.lit(0.5), weights=judged.select("doc_id", weight.alias("weight")))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str, vocabulary: str = lexicon_bpe.VOCABULARY) -> DataFrame:
    """(doc_id, source, n_tokens, ids, decodes), a row for every time that a document is taken.

    A text whose ids don't give its bytes back, which takes a vocabulary that lacks some byte, stays and is marked.
    """
    ids = lexicon_bpe.encode(docs.select("doc_id", "source", "text"), lexicon_bpe.build_lexicon(docs, vocabulary), vocabulary)
    return ids.select("doc_id", "source", "n_tokens", "ids", "decodes")


STAGES: list[tuple[str, Stage]] = [
    ("quality classifier", quality),
    ("simhash near-dedup", near_duplicates),
    ("suffix-array dedup", repeated_passages),
    ("source mixing", mix_sources),
    ("bpe encoding", encode),
]

#: SQL expresses neither the latent vectors nor the Golay search nor the merges: tests hold each stage's rows against
#: brute force instead.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after another over the documents of sf_dir."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        before, docs = docs, stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = kept(docs)
            dropped(before)
    return docs
