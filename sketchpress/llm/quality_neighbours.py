"""Quality classifier: labelled documents vote on their neighbours in a latent-semantic space.

A bounded number of labelled documents gives the vocabulary, the projection and the voting vectors. Every document
is then projected and compared with every voting vector by exact cosine products, a block of documents at a time.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sketchpress.llm.store import append_columns
from sketchpress.llm.text_batches import batch_words, word_spans

#: Bound on the labelled rows that a model is fitted on: the voters with the lowest hash of their doc_id.
MAX_VOTERS = 4096
#: Bound on the vocabulary of the fit: the terms that most voters have. Texts are scored by these terms alone.
MAX_TERMS = 8192
DIMENSIONS = 64
NEIGHBOURS = 25
BLOCK = 256
#: A word's share of toxic voters counts so many voters of the average share besides its own, so that rare words stay low.
TOXIC_PRIOR = 5
#: A toxic_score from here on says that a text is toxic; such texts aren't kept.
TOXIC_THRESHOLD = 0.5
DIGITS = 5
#: Two terms of a document's shape: tokens that repeat the one before, and unusual punctuation, each per hundred
#: tokens and beyond the share that ordinary prose has.
_ORDINARY = 10
_REPEATS, _ODD_MARKS = np.uint64(0), np.uint64(1)
_PLAIN_MARKS = np.sort(word_spans(b". , ; : ! ? ' \" - ( ) ., \". .\" ,\" ?\" !\"", marks=True)[0])


def _frequency(terms: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Damped frequency of words; the terms of the shape count in full."""
    return np.where(terms <= _ODD_MARKS, counts, np.log1p(counts)).astype(np.float32)


def document_terms(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct terms of one document and their counts; the terms of its shape come first."""
    if not len(hashes):
        return hashes, np.zeros(0, dtype=np.int64)
    terms, counts = np.unique(hashes, return_counts=True)
    odd = counts[((terms & np.uint64(1)) == 1) & ~np.isin(terms, _PLAIN_MARKS)].sum()
    shape = np.rint(100 * np.array([(hashes[1:] == hashes[:-1]).sum(), odd]) / len(hashes)).astype(np.int64) - _ORDINARY
    there = shape > 0
    return np.r_[np.array([_REPEATS, _ODD_MARKS])[there], terms], np.r_[shape[there], counts]


@dataclass(frozen=True)
class LatentVoters:
    """terms: sorted word hashes; idf and axes: a row per term; vectors: unit rows; quality, toxic: labels in [0, 1];
    toxic_share: of each term, the part of its voters that are toxic."""

    terms: np.ndarray
    idf: np.ndarray
    axes: np.ndarray
    vectors: np.ndarray
    quality: np.ndarray
    toxic: np.ndarray
    toxic_share: np.ndarray

    def toxicity(self, documents: list[np.ndarray]) -> np.ndarray:
        """The greatest share of toxic voters that a known word of each document has; NaN where no word is known."""
        scores = np.full(len(documents), np.nan)
        for i, hashes in enumerate(documents if len(self.terms) else []):
            words = np.unique(hashes)
            at = np.minimum(np.searchsorted(self.terms, words), len(self.terms) - 1)
            scores[i] = self.toxic_share[at[self.terms[at] == words]].max(initial=-1)
        return np.where(scores < 0, np.nan, scores)

    def project(self, documents: list[np.ndarray]) -> np.ndarray:
        """Unit latent vectors of documents given as word hashes. Rows are zero where no word is known."""
        out = np.zeros((len(documents), self.axes.shape[1]), dtype=np.float32)
        terms, counts = zip(*map(document_terms, documents))
        owner, hashes, count = np.repeat(np.arange(len(documents)), list(map(len, terms))), np.concatenate(terms), np.concatenate(counts)
        if not len(self.terms) or not len(hashes):
            return out
        at = np.minimum(np.searchsorted(self.terms, hashes), len(self.terms) - 1)
        known = self.terms[at] == hashes
        doc, term = owner[known], at[known]
        if not len(doc):
            return out
        weight = _frequency(hashes[known], count[known]) * self.idf[term]
        first = np.flatnonzero(np.r_[True, doc[1:] != doc[:-1]])
        out[doc[first]] = np.add.reduceat(self.axes[term] * weight[:, None], first, axis=0)
        return _unit(out)

    def vote(self, points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Similarity-weighted mean labels of the NEIGHBOURS nearest voters; ties at the last place all vote.

        Only positive similarities vote; NaN where there is none.
        """
        scores = np.full((2, len(points)), np.nan)
        labels = np.stack([self.quality, self.toxic, np.ones(len(self.quality))], axis=1).astype(np.float32)
        for at in range(0, len(points) if len(self.vectors) else 0, BLOCK):
            cosine = np.round(points[at : at + BLOCK] @ self.vectors.T, DIGITS)
            k = min(NEIGHBOURS, cosine.shape[1])
            last = np.partition(cosine, cosine.shape[1] - k, axis=1)[:, cosine.shape[1] - k]
            cosine[(cosine < last[:, None]) | (cosine < 0)] = 0
            sums = (cosine @ labels).astype(np.float64)
            with np.errstate(invalid="ignore", divide="ignore"):
                scores[:, at : at + BLOCK] = (sums[:, :2] / np.where(sums[:, 2:] > 0, sums[:, 2:], np.nan)).T
        return scores[0], scores[1]


def _unit(rows: np.ndarray) -> np.ndarray:
    norm = np.linalg.norm(rows, axis=1, keepdims=True)
    return np.divide(rows, norm, out=np.zeros_like(rows), where=norm > 1e-9)


def _documents(texts: list[str | None]):
    for _, group, hashes, _, _, bounds in batch_words(texts, marks=True):
        yield [hashes[bounds[j] : bounds[j + 1]] for j in range(len(group))]


def fit(docs: DataFrame, labels: DataFrame, max_voters: int = MAX_VOTERS, dimensions: int = DIMENSIONS) -> LatentVoters:
    """Fit on at most max_voters labelled documents.

    Labels of one doc_id given several times count once (lowest quality, highest toxic); rows without doc_id or
    quality don't count, and a missing toxic counts as 0. Several rows of one doc_id in docs are several voters; null
    and wordless texts are voters without a direction. Without labelled documents the model has no voters. Labels of
    any whole-number type will do; other columns play no part.
    """
    chosen = (
        labels.where("doc_id is not null and quality is not null").groupBy("doc_id")
        .agg(F.min("quality").cast("int").alias("quality"), F.max(F.coalesce("toxic", F.lit(0))).cast("int").alias("toxic"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_voters)
    )
    chosen = chosen.withColumn("doc_id", F.col("doc_id").cast("long"))
    voters = docs.select(F.col("doc_id").cast("long"), "text").join(F.broadcast(chosen), "doc_id")

    def words(batches):
        for batch in batches:
            distinct = [document_terms(x) for group in _documents(batch.column("text").to_pylist()) for x in group]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("doc_id", "quality", "toxic")), pa.array([u.view(np.int64) for u, _ in distinct], pa.list_(pa.int64())), pa.array([c for _, c in distinct], pa.list_(pa.int64()))],
                names=["doc_id", "quality", "toxic", "terms", "counts"],
            )

    rows = voters.mapInArrow(words, "doc_id long, quality int, toxic int, terms array<long>, counts array<long>").toArrow()
    rows = rows.sort_by([("doc_id", "ascending")]).combine_chunks()
    terms = [np.asarray(x.values).view(np.uint64) for x in rows.column("terms")]
    counts = [np.asarray(x.values) for x in rows.column("counts")]
    labels_of = [np.asarray(rows.column(c).to_numpy(), dtype=np.float64) for c in ("quality", "toxic")]
    return _decompose(terms, counts, *labels_of, dimensions)


def _decompose(terms: list[np.ndarray], counts: list[np.ndarray], quality: np.ndarray, toxic: np.ndarray, dimensions: int) -> LatentVoters:
    n = len(terms)
    all_terms, df = np.unique(np.concatenate([np.zeros(0, np.uint64), *terms]), return_counts=True)
    top = np.sort(np.lexsort((all_terms, -df))[:MAX_TERMS])
    vocabulary, df = all_terms[top], df[top]
    idf = np.log((1 + n) / (1 + df)).astype(np.float32) + 1
    if not len(vocabulary):
        return LatentVoters(vocabulary, idf, np.zeros((0, dimensions), np.float32), np.zeros((n, dimensions), np.float32), quality, toxic, idf)
    dense, toxic_df = np.zeros((n, len(vocabulary)), dtype=np.float32), np.zeros(len(vocabulary))
    for i, (u, c) in enumerate(zip(terms, counts)):
        at = np.minimum(np.searchsorted(vocabulary, u), len(vocabulary) - 1)
        known = vocabulary[at] == u
        toxic_df[at[known]] += toxic[i]
        dense[i, at[known]] = _frequency(u[known], c[known]) * idf[at[known]]
    dense /= np.maximum(np.linalg.norm(dense, axis=1, keepdims=True), 1e-9)
    k = min(dimensions, n, len(vocabulary))
    basis = np.random.default_rng(0).standard_normal((len(vocabulary), min(k + 16, n, len(vocabulary)))).astype(np.float32)
    for _ in range(4):  # subspace iteration towards the leading right singular vectors
        basis, _ = np.linalg.qr(dense.T @ (dense @ basis))
    _, _, right = np.linalg.svd(dense @ basis, full_matrices=False)
    axes = (basis @ right.T)[:, :k].astype(np.float32)
    share = (toxic_df + TOXIC_PRIOR * toxic.mean()) / (df + TOXIC_PRIOR)
    return LatentVoters(vocabulary, idf, axes, _unit(dense @ axes), quality, toxic, share)


def classify(docs: DataFrame, model: LatentVoters, threshold: float = 0.5, toxic_threshold: float = TOXIC_THRESHOLD) -> DataFrame:
    """docs with quality_score, toxic_score and keep; input columns of these names are replaced.

    toxic_score is the greatest smoothed share of toxic voters among those that have one of the text's words. keep is
    false where quality_score is below the threshold, where toxic_score reaches toxic_threshold, and for null or
    wordless texts, whose scores are null. A text none of whose words is known, or a model without voters, gives null
    scores and keep = true. Repeated rows are scored alike; a text of any length is scored whole; no documents give no
    rows. Other columns stay as they are.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        voters = shared.value

        def compute(batch: pa.RecordBatch) -> list[pa.Array]:
            quality, toxic, wordless = [], [], []
            for group in _documents(batch.column("text").to_pylist()):
                q, t = voters.vote(voters.project(group))[0], voters.toxicity(group)
                quality.append(q), toxic.append(t), wordless.append([not len(x) for x in group])
            q, t = np.round(np.concatenate(quality), DIGITS), np.round(np.concatenate(toxic), DIGITS)
            keep = ~np.concatenate(wordless) & ~(q < threshold) & ~(t >= toxic_threshold)
            return [pa.array(q, mask=np.isnan(q)), pa.array(t, mask=np.isnan(t)), pa.array(keep)]

        return compute

    added = [T.StructField("quality_score", T.DoubleType()), T.StructField("toxic_score", T.DoubleType()), T.StructField("keep", T.BooleanType())]
    return append_columns(docs, added, make)
