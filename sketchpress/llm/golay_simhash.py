"""Near duplicates: SimHash fingerprints, found through codewords of the binary Golay code.

The 23-bit Golay code is perfect: every word has exactly one codeword within 3 bits. A word at distance 3 from it has
five more at distance 4. Taking these six (or the one, where it is nearer) as the keys of a segment, any two segments
that differ in at most 2 bits share a key. A fingerprint has SEGMENTS of them. Among segments that share at most E
errors, no more than E // 3 have over 2, so with 5 segments any 11 errors leave two segments that share a key; these
pairs of segments are what documents are joined by. Beyond 11 errors of 115 the search is approximate: it finds what
two segments with at most 2 errors each, or a codeword shared by more distant ones, bring together.

A first search by the nearest codewords alone (10 keys each) links most copies; the full one (about 284 keys) then only
looks at pairs that are not connected yet, which gives the same groups without the pairs within a large one. Both
compare whole fingerprints in the bucket: no pair that shares a key is dropped by less than its distance.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchpress.llm.components import connected_components
from sketchpress.llm.store import dropped, kept, release
from sketchpress.llm.text_batches import batch_words, mix64

BITS = 256
SEGMENTS = 5
SEGMENT_BITS = 23
#: Documents whose fingerprints differ in at most this many of BITS bits are near duplicates: a cosine of about 0.89.
MAX_DISTANCE = 38
#: Buckets of more members are searched row by row instead of gap by gap; both find the same pairs.
LARGE_BUCKET = 128
_GENERATOR = 0xC75
_PRINTS = ["f0", "f1", "f2", "f3"]
_PAIRS = list(combinations(range(SEGMENTS), 2))
#: The full search takes so many of the pairs of segments at a time: its rows carry whole fingerprints, and a round's
#: rows leave the disk before the next round's are written.
ROUND = 2


def _remainder(word: int) -> int:
    for bit in range(SEGMENT_BITS - 1, 10, -1):
        if word >> bit & 1:
            word ^= _GENERATOR << (bit - 11)
    return word


def _tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Syndromes of the upper 12 bits; for each syndrome, up to six error patterns, and how many there are."""
    upper = np.array([_remainder(i << 11) for i in range(4096)], dtype=np.int64)
    single = [_remainder(1 << b) for b in range(SEGMENT_BITS)]
    patterns, count = np.zeros((2048, 6), dtype=np.int64), np.zeros(2048, dtype=np.int64)
    for weight in range(5):
        for bits in combinations(range(SEGMENT_BITS), weight):
            syndrome = 0
            for b in bits:
                syndrome ^= single[b]
            at = count[syndrome]
            if weight == 4 and patterns[syndrome, 0].item().bit_count() < 3:
                continue
            patterns[syndrome, at] = sum(1 << b for b in bits)
            count[syndrome] = at + 1
    return upper, patterns, count


_UPPER, _PATTERNS, _COUNT = _tables()


def codeword_indices(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For 23-bit words: six codeword indices of 12 bits, and which of the six count."""
    words = words.astype(np.int64)
    syndrome = _UPPER[words >> 11] ^ (words & 2047)
    return (words[..., None] ^ _PATTERNS[syndrome]) >> 11, np.arange(6) < _COUNT[syndrome][..., None]


def segments(prints: np.ndarray) -> np.ndarray:
    """The first 115 bits of fingerprints (n x 4 words of 64 bits) as n x 5 words of 23 bits."""
    low, mask = prints.astype(np.uint64), np.uint64((1 << SEGMENT_BITS) - 1)
    parts = [low[:, 0] & mask, (low[:, 0] >> np.uint64(23)) & mask, low[:, 1] & mask, (low[:, 1] >> np.uint64(23)) & mask]
    last = (low[:, 0] >> np.uint64(46)) | ((low[:, 1] >> np.uint64(46)) << np.uint64(18))
    return np.stack([*parts, last & mask], axis=1)


def search_keys(prints: np.ndarray, nearest: bool = False, chosen: range = range(len(_PAIRS))) -> tuple[np.ndarray, np.ndarray]:
    """(keys, number of keys of each fingerprint), the keys of one after those of the other.

    A key is a pair of segments, of the chosen ones, with a codeword of each; with nearest, the nearest codewords alone.
    """
    index, counts = codeword_indices(segments(prints))
    if nearest:
        index, counts = index[..., :1], counts[..., :1]
    n, each = len(prints), index.shape[-1] ** 2
    keys = np.empty((n, len(chosen), each), dtype=np.int32)
    valid = np.empty(keys.shape, dtype=bool)
    for at, p in enumerate(chosen):
        a, b = _PAIRS[p]
        keys[:, at] = (p << 24 | index[:, a, :, None] << 12 | index[:, b, None, :]).reshape(n, each)
        valid[:, at] = (counts[:, a, :, None] & counts[:, b, None, :]).reshape(n, each)
    return keys[valid], valid.sum((1, 2))


def simhash(hashes: np.ndarray) -> np.ndarray:
    """256 bits as four words of 64: signs of the sum of the words' bits, a word weighing the root of its count."""
    words, counts = np.unique(hashes, return_counts=True)
    total = np.zeros(BITS, dtype=np.float32)
    for at in range(0, len(words), 4096):
        part = words[at : at + 4096]
        mixed = np.stack([mix64(part + np.uint64(salt)) for salt in (1, 77, 99, 123)], axis=1)
        bits = np.unpackbits(mixed.view(np.uint8), axis=1).astype(np.float32)
        weight = np.sqrt(counts[at : at + 4096]).astype(np.float32)
        total += 2 * (weight @ bits) - weight.sum()
    return np.packbits(total > 0).view(np.uint64)


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, f0, f1, f2, f3) of the documents that have a doc_id and at least one word."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            for first, group, hashes, _, _, bounds in batch_words(batch.column("text").to_pylist()):
                some = [j for j in range(len(group)) if bounds[j] < bounds[j + 1]]
                if some:
                    prints = np.stack([simhash(hashes[bounds[j] : bounds[j + 1]]) for j in some]).view(np.int64)
                    columns = [pa.array(ids[first + np.array(some)]), *(pa.array(np.ascontiguousarray(prints[:, k])) for k in range(4))]
                    yield pa.RecordBatch.from_arrays(columns, names=["doc_id", *_PRINTS])

    return docs.where("doc_id is not null and text <> ''").select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, f0 long, f1 long, f2 long, f3 long")


def _keyed(nearest: bool, carried: list[str], chosen: range = range(len(_PAIRS))):
    """A row for each key, with the carried columns; in the order of the keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                batch = whole.slice(at, 1000)
                prints = np.stack([batch.column(c).to_numpy() for c in _PRINTS], axis=1)
                keys, n = search_keys(prints.view(np.uint64), nearest, chosen)
                order = np.argsort(keys, kind="stable")
                row = np.repeat(np.arange(len(prints)), n)[order]
                columns = [keys[order], *(batch.column(c).to_numpy()[row] for c in carried)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["key", *carried])

    return run


def _runs(batches: Iterator[pa.RecordBatch], names: list[str]) -> Iterator[list[np.ndarray]]:
    """Columns of sorted batches, cut so that rows of one value of the first column stay together."""
    held: list[list[np.ndarray]] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [batch.column(c).to_numpy() for c in names]
        key = columns[0]
        if key[0] == key[-1] and held and held[-1][0][-1] == key[0]:
            held.append(columns)
            continue
        cut = int(np.searchsorted(key, key[-1]))  # the last run may go on in the next batch
        yield [np.concatenate(x) for x in zip(*held, [c[:cut] for c in columns])]
        held = [[c[cut:] for c in columns]]
    if held:
        yield [np.concatenate(x) for x in zip(*held)]


def _first_links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links (a, b) that connect, in each bucket, just what its near pairs connect."""
    for key, ids, *prints in _runs(batches, ["key", "doc_id", *_PRINTS]):
        first, length = _lengths(key)
        rows = np.stack(prints, axis=1).view(np.uint64)
        shared = np.flatnonzero(length > 1)
        yield from _pairs([p for k in shared for p in _spanning(ids[first[k] : first[k] + length[k]], rows[first[k] : first[k] + length[k]])])


def _candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The near pairs (a, b) of a bucket whose labels differ."""
    for key, ids, label, *words in _runs(batches, ["key", "doc_id", "label", *_PRINTS]):
        if not len(key):
            continue
        prints = np.stack(words, axis=1).view(np.uint64)
        first, length = _lengths(key)
        mixed = np.minimum.reduceat(label, first) != np.maximum.reduceat(label, first)
        at, gap, pairs = np.flatnonzero(np.repeat(mixed & (length <= LARGE_BUCKET), length)), 1, []
        while len(at := at[at + gap < len(key)]) and len(at := at[key[at] == key[at + gap]]):
            near = at[(label[at] != label[at + gap]) & _near(prints[at], prints[at + gap])]
            pairs.append(np.stack([ids[near], ids[near + gap]], axis=1))
            gap += 1
        for k in np.flatnonzero(mixed & (length > LARGE_BUCKET)):
            part = slice(first[k], first[k] + length[k])
            labels, counts = np.unique(label[part], return_counts=True)
            for i in np.flatnonzero(label[part] != labels[counts.argmax()]) + first[k]:
                near = (label[part] != label[i]) & _near(prints[part], prints[i])
                pairs.append(np.stack([np.full(near.sum(), ids[i]), ids[part][near]], axis=1))
        yield from _pairs(pairs)


def _lengths(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]][: len(key)])
    return first, np.diff(np.r_[first, len(key)])


def _pairs(pairs: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
    if pairs and len(found := np.concatenate(pairs)):
        found = np.unique(np.sort(found, axis=1), axis=0)
        yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(found[:, k])) for k in (0, 1)], names=["a", "b"])


def _near(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b).sum(axis=-1, dtype=np.int64) <= MAX_DISTANCE


def _spanning(ids: np.ndarray, prints: np.ndarray) -> Iterator[np.ndarray]:
    """Links that connect just what all near pairs of a large bucket connect: a search that meets each row once."""
    left = np.arange(len(ids))
    while len(left):
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            at = queue.pop()
            near = _near(prints[left], prints[at])
            found, left = left[near], left[~near]
            if len(found):
                yield np.stack([np.full(len(found), ids[at]), ids[found]], axis=1)
                queue.extend(found)


def _in_order(rows: DataFrame) -> DataFrame:
    return rows.repartition("key").sortWithinPartitions("key")


def _links(labelled: DataFrame, chosen: range) -> DataFrame:
    """(a, b): the near pairs of unlike labels that share a key of the chosen pairs of segments."""
    rows = labelled.mapInArrow(_keyed(False, ["doc_id", "label", *_PRINTS], chosen), "key int, doc_id long, label long, f0 long, f1 long, f2 long, f3 long")
    return kept(_in_order(rows).mapInArrow(_candidates, "a long, b long").distinct())


def near_duplicates(docs: DataFrame) -> DataFrame:
    """(doc_id, duplicate_of): every document that a kept one stands for, each group keeping its least doc_id.

    Groups are connected components of near pairs. Null doc_ids, and null, empty or wordless texts, are never
    duplicates. Rows that share a doc_id are one document; texts of any length count whole. No documents, or none
    alike, give no rows. Other columns of docs play no part.
    """
    prints = kept(fingerprints(docs))
    same = prints.groupBy(*_PRINTS).agg(F.min("doc_id").alias("least"))
    unique = kept(same.select(F.col("least").alias("doc_id"), *_PRINTS))
    wide = "doc_id long, f0 long, f1 long, f2 long, f3 long"
    first = kept(_in_order(unique.mapInArrow(_keyed(True, ["doc_id", *_PRINTS]), f"key int, {wide}")).mapInArrow(_first_links, "a long, b long").distinct())
    roots = connected_components(first)
    labelled = kept(unique.join(roots, F.col("doc_id") == F.col("node"), "left").select("doc_id", F.coalesce("root", "doc_id").alias("label"), *_PRINTS))
    found = [first]
    for at in range(0, len(_PAIRS), ROUND):
        found.append(_links(labelled, range(at, min(at + ROUND, len(_PAIRS)))))
        release(docs.sparkSession)
    near = reduce(DataFrame.union, found)
    copies = prints.join(same, _PRINTS).where("doc_id <> least").select("doc_id", "least")
    groups = connected_components(near.union(copies))
    dropped(prints, unique, labelled, *found)
    return groups.where("node <> root").select(F.col("node").alias("doc_id"), F.col("root").alias("duplicate_of"))


def drop_near_duplicates(docs: DataFrame) -> DataFrame:
    """docs with one document of each group of near duplicates.

    Rows that share doc_id and text are one document, of which one row stays: the least as JSON, so that what differs in
    other columns doesn't leave the choice to chance. Rows that share a doc_id alone stay, as do null doc_ids and texts.
    """
    gone = near_duplicates(docs).select("doc_id")
    left = docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    repeated = kept(docs.groupBy("doc_id").count().where("count > 1 and doc_id is not null").select("doc_id"))
    if repeated.isEmpty():
        return left
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    once = left.join(repeated, "doc_id", "left_semi").groupBy("doc_id", "text").agg(F.min_by(row, F.to_json(row)).alias("row"))
    return left.join(repeated, "doc_id", "left_anti").select(*docs.columns).unionByName(once.select("row.*"))
