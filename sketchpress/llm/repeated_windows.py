"""Suffix-array dedup: all places where WINDOW words in a row occur more than once.

The suffixes of all texts are ordered only through their first WINDOW words, most significant digit first, and a suffix
is dropped as soon as nothing else has its digits; those left equal after the last digit are the repeated windows.

The first digit is DIGIT words long, and need not be read at every suffix: a window holds WINDOW - DIGIT + 1 runs of
DIGIT words, and the one with the least hash stands at the same place in every copy of the window. Suffixes are thus
sent to the bucket of their least run, one row for all neighbours that share it (about one word in 18). First digits
are counted before, and rows whose digit stands alone aren't sent, but for those whose slot some other digit shares. A
bucket then orders its suffixes by the second digit, which is all their words; buckets that hold more than HELD rows,
those of text that stands everywhere, are ordered by it across tasks instead.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sketchpress.llm.slots import in_slots, read_slots, write_slots
from sketchpress.llm.store import append_columns, dropped, fresh, kept, release, sorted_runs
from sketchpress.llm.text_batches import batch_words, mix64, word_spans

WINDOW = 50
DIGIT = 16
#: Suffixes of a bucket that a task holds at once; buckets of more are ordered by further digits across tasks.
HELD = 1 << 18
_SPANS = "array<struct<start_word:int,end_word:int,kept:boolean>>"
_STRETCH = "doc_id long, version long, start int, last int, first boolean"


def _join(a: np.ndarray, b: np.ndarray, salt: int) -> np.ndarray:
    return mix64(a * np.uint64(0x9E3779B97F4A7C15) + b + np.uint64(salt))


def _doubled(hashes: np.ndarray, most: int) -> list[np.ndarray]:
    """Hashes of the 1, 2, 4, ... up to most words that begin at each place."""
    levels, n = [hashes], 1
    while 2 * n <= most:
        x = levels[-1]
        levels.append(_join(x[:-n], x[n:], n) if len(x) > n else x[:0])
        n *= 2
    return levels


def _run_hash(levels: list[np.ndarray], n: int, starts: np.ndarray, salt: int) -> np.ndarray:
    """Hash of the n words from each start, put together from the powers of two in n."""
    out, at = np.full(len(starts), salt, dtype=np.uint64), starts
    for k in range(len(levels) - 1, -1, -1):
        if n >> k & 1:
            out = _join(out, levels[k][at], salt)
            at = at + (1 << k)
    return out


def _first_digits(levels: list[np.ndarray], n: int) -> np.ndarray:
    return _run_hash(levels, DIGIT, np.arange(max(0, n - DIGIT + 1)), 5)


def _carriers(digits: np.ndarray, starts: np.ndarray, window: int) -> np.ndarray:
    """For each window start, the place of the first run of DIGIT words with the least hash within the window."""
    views = np.lib.stride_tricks.sliding_window_view(digits, window - DIGIT + 1)
    out = np.empty(len(starts), dtype=np.int64)
    for at in range(0, len(starts), 1 << 16):
        part = starts[at : at + (1 << 16)]
        out[at : at + (1 << 16)] = part + views[part].argmin(axis=1)
    return out


def _window_starts(bounds: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(document, place among all words) of each window that lies within a document."""
    n = np.maximum(0, np.diff(bounds) - window + 1)
    doc = np.repeat(np.arange(len(n)), n)
    return doc, np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n) + bounds[doc]


def _pieces(batch: pa.RecordBatch, window: int):
    for first, group, hashes, _, _, bounds in batch_words(batch.column("text").to_pylist()):
        doc, start = _window_starts(bounds, window)
        if len(start):
            levels = _doubled(hashes, window)
            digits = _first_digits(levels, len(hashes))
            yield first, bounds, doc, start, levels, digits, _carriers(digits, start, window)


def _changes(*columns: np.ndarray) -> np.ndarray:
    """Where any of the columns differs from the row before; the first row counts."""
    n = len(columns[0])
    new = np.ones(n, dtype=bool)
    if n:
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return np.flatnonzero(new)


def _first_digit_rows(window: int):
    """The first digit of each bucket that a text has suffixes in, a row for each time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, _, doc, _, _, digits, carrier in _pieces(batch, window):
                yield pa.RecordBatch.from_arrays([pa.array(digits[carrier[_changes(carrier, doc)]].view(np.int64))], names=["digit"])

    return run


def _bucket_rows(window: int, repeated: str):
    """(digit, doc_id, version, place, before, windows): the suffixes of a text that share a least run, which is at word
    place; the first of them begins `before` words earlier, and windows are their second digits. Left out are digits
    that aren't in the slots of the repeated ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slots = read_slots(repeated)
        for batch in batches:
            ids, version = batch.column("doc_id").to_numpy(), batch.column("version").to_numpy()
            for first, bounds, doc, start, levels, digits, carrier in _pieces(batch, window):
                new = _changes(carrier, doc)
                n, some = np.diff(np.r_[new, len(start)]), in_slots(slots, digits[carrier[new]])
                sent, n, new = start[np.repeat(some, n)], n[some], new[some]
                place, owner = carrier[new], first + doc[new]
                windows = pa.ListArray.from_arrays(pa.array(np.cumsum(np.r_[0, n]).astype(np.int32)), pa.array(_run_hash(levels, window, sent, 7).view(np.int64)))
                columns = [digits[place].view(np.int64), ids[owner], version[owner], (place - bounds[doc[new]]).astype(np.int32), (place - start[new]).astype(np.int32)]
                yield pa.RecordBatch.from_arrays([*map(pa.array, columns), windows], names=_BUCKET_COLUMNS)

    return run


_BUCKET_COLUMNS = ["digit", "doc_id", "version", "place", "before", "windows"]
_BUCKET = "digit long, doc_id long, version long, place int, before int, windows array<long>"


def _in_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Stretches of repeated windows from rows in the order of bucket, document and place."""
    for rows in sorted_runs(batches, _BUCKET_COLUMNS):
        digit, ids, version, place, before = (rows.column(c).to_numpy() for c in _BUCKET_COLUMNS[:5])
        single = np.zeros(len(digit), dtype=bool)
        single[_changes(digit, ids, version, place)] = True  # rows that are repeated count once
        at = np.flatnonzero(single)
        begins = _changes(digit[at])
        at = at[np.repeat(np.diff(np.r_[begins, len(at)]) > 1, np.diff(np.r_[begins, len(at)]))] if len(at) else at
        if not len(at):
            continue
        lists = rows.column("windows").take(pa.array(at))
        windows, n = np.asarray(lists.values)[lists.offsets[0].as_py() : lists.offsets[-1].as_py()], np.diff(np.asarray(lists.offsets))
        row = np.repeat(at, n)
        start = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) + (place - before)[row]
        order = np.argsort(windows, kind="stable")  # equal windows stay in the order of document and place
        begins = _changes(windows[order], digit[row[order]])
        size = np.diff(np.r_[begins, len(order)])
        first = np.zeros(len(order), dtype=bool)
        first[order[begins]] = True
        again = np.zeros(len(order), dtype=bool)
        again[order[np.repeat(size > 1, size)]] = True
        yield from _stretches(ids[row[again]], version[row[again]], start[again], first[again])


def _stretches(ids: np.ndarray, version: np.ndarray, start: np.ndarray, first: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Windows one after another in a document as one row each."""
    if not len(ids):
        return
    new = _changes(ids, version, start - np.arange(len(start)), first)
    last = start[np.r_[new[1:], len(start)] - 1]
    columns = [ids[new], version[new], start[new].astype(np.int32), last.astype(np.int32), first[new]]
    yield pa.RecordBatch.from_arrays([*map(pa.array, columns)], names=["doc_id", "version", "start", "last", "first"])


def _across_tasks(rows: DataFrame) -> DataFrame:
    """The same of buckets of any size: windows are grouped with partial sums, and those that repeat joined back."""
    each = rows.select("digit", "doc_id", "version", (F.col("place") - F.col("before")).alias("begin"), F.posexplode("windows").alias("o", "window"))
    each = kept(each.select("digit", "window", F.struct("doc_id", "version", (F.col("begin") + F.col("o")).alias("start")).alias("at")))
    again = each.groupBy("digit", "window").agg(F.min("at").alias("least"), F.max("at").alias("most")).where("least <> most")
    found = each.join(again, ["digit", "window"]).select("at.*", (F.col("at") == F.col("least")).alias("first"))
    return found.select("doc_id", "version", F.col("start").cast("int"), F.col("start").cast("int").alias("last"), "first").distinct()


def _merge(start: np.ndarray, last: np.ndarray, first: np.ndarray, window: int) -> list[dict]:
    """Stretches of words from stretches of windows; those that touch or overlap make one."""
    spans = []
    for kept_ in (False, True):
        some = first == kept_
        if some.any():
            order = np.argsort(start[some], kind="stable")
            a, b = start[some][order], np.maximum.accumulate(last[some][order])
            cut = np.flatnonzero(a[1:] > b[:-1] + window)
            spans += [{"start_word": int(x), "end_word": int(y) + window, "kept": kept_} for x, y in zip(a[np.r_[0, cut + 1]], b[np.r_[cut, len(b) - 1]])]
    return sorted(spans, key=lambda s: (s["start_word"], s["kept"]))


def _spans(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("start_word", pa.int32()), ("end_word", pa.int32()), ("kept", pa.bool_())]))
        for batch in batches:
            spans = []
            for start, last, first in zip(*(batch.column(c) for c in ("starts", "lasts", "firsts"))):
                spans.append(_merge(np.asarray(start.values), np.asarray(last.values), np.asarray(first.values.to_numpy(zero_copy_only=False)), window))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("version"), pa.array(spans, kind)], names=["doc_id", "version", "spans"])

    return run


def _version() -> Column:
    return F.xxhash64("text")


def document_spans(docs: DataFrame, window: int = WINDOW, held: int = HELD) -> DataFrame:
    """(doc_id, version, spans): for each text with repeated windows, the stretches of words that these cover.

    version is a hash of the text. Stretches with kept = true are covered by windows that occur here first (by doc_id,
    version, then place), the others by windows that occur earlier; windows that touch or overlap make one stretch.
    Words are counted from 0, the end is exclusive. Repeats within one text count. Rows that share doc_id and text are
    one document; rows that share a doc_id alone are texts of their own. Null doc_ids and null or shorter texts have no
    windows, no documents give no rows, other columns play no part.
    """
    if window < DIGIT:
        raise ValueError(f"a window has at least {DIGIT} words")
    texts = docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("long"), _version().alias("version"), "text")
    counts = texts.select("text").mapInArrow(_first_digit_rows(window), "digit long").groupBy("digit").count()
    repeated = kept(counts.where("count > 1"))
    large = kept(repeated.where(F.col("count") > held).select("digit"))  # one in held rows at most
    rows = texts.mapInArrow(_bucket_rows(window, write_slots(repeated, F.col("digit"))), _BUCKET)
    dropped(repeated)
    if large.isEmpty():
        small, across = rows, None
    else:
        small, across = rows.join(F.broadcast(large), "digit", "left_anti"), _across_tasks(rows.join(F.broadcast(large), "digit", "left_semi"))
    ordered = small.repartition("digit").sortWithinPartitions("digit", "doc_id", "version", "place")
    found = ordered.mapInArrow(_in_buckets, _STRETCH)
    if across is not None:
        found = found.union(across)
    lists = found.groupBy("doc_id", "version").agg(*[F.collect_list(c).alias(f"{c}s") for c in ("start", "last", "first")])
    return lists.mapInArrow(_spans(window), f"doc_id long, version long, spans {_SPANS}")


def repeated_spans(docs: DataFrame, window: int = WINDOW, held: int = HELD) -> DataFrame:
    """document_spans with a row for each stretch: (doc_id, start_word, end_word, kept)."""
    return document_spans(docs, window, held).select("doc_id", F.inline("spans"))


def cut_repeats(docs: DataFrame, window: int = WINDOW, held: int = HELD) -> DataFrame:
    """docs with each repeated window left at its first occurrence only; texts without a word left are dropped.

    What goes is cut from the first byte of its first word to the next word that stays. n_chars, where docs has it,
    follows the text. Rows with null doc_id, and texts without repeats, stay as they are, wordless ones too; so do all
    other columns, whatever their names.
    """
    doc, version, spans = fresh(docs, "span_doc", "span_version", "spans")
    (left,) = fresh(docs.withColumn(spans, F.lit(0)), "left_text")
    found = document_spans(docs, window, held).withColumn("spans", F.filter("spans", lambda s: ~s["kept"])).where("size(spans) > 0")
    found = kept(found.select(F.col("doc_id").alias(doc), F.col("version").alias(version), F.col("spans").alias(spans)))
    release(docs.sparkSession)  # the suffixes leave the disk before the texts go there
    joined = docs.join(found, (docs["doc_id"].cast("long") == found[doc]) & (F.xxhash64(docs["text"]) == found[version]), "left").drop(doc, version)

    def make():
        def compute(batch: pa.RecordBatch) -> list[pa.Array]:
            pairs = zip(batch.column("text").to_pylist(), batch.column(spans).to_pylist())
            return [pa.array([_cut(t, s) if s else t for t, s in pairs], pa.string())]

        return compute

    out = append_columns(joined, [T.StructField(left, T.StringType())], make).where(F.col(spans).isNull() | F.col(left).isNotNull())
    changed = {"text": F.col(left)}
    if "n_chars" in docs.columns:
        changed["n_chars"] = F.when(F.col(spans).isNull(), F.col("n_chars")).otherwise(F.length(left)).cast(docs.schema["n_chars"].dataType)
    return out.select(*[changed.get(c, F.col(f"`{c}`")).alias(c) for c in docs.columns])


def _cut(text: str, spans: list[dict]) -> str | None:
    """The text less the spans; None where no word is left."""
    data = text.encode("utf-8", "surrogatepass")
    _, starts, _ = word_spans(data)
    starts = np.r_[starts, len(data)]
    left, at, words = [], 0, len(starts) - 1
    end_word = 0
    for s in spans:
        left.append(data[at : max(at, int(starts[s["start_word"]]))])
        words -= max(0, s["end_word"] - max(end_word, s["start_word"]))
        at, end_word = max(at, int(starts[s["end_word"]])), max(end_word, s["end_word"])
    left.append(data[at:])
    return b"".join(left).decode("utf-8", "surrogatepass") if words > 0 else None
