"""Byte-pair encoding through a lexicon: frequent words are looked up in a minimal acyclic transducer.

The transducer reads the bytes of a word and adds up a number on its arcs; the number of a word is its place among the
lexicon's words in order, and gives its token ids. Words with a common ending share states. The lexicon is one file,
which each task maps into memory. Words that it lacks are merged pair by pair, so every result is exact.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import mmap
import re
import struct
from array import array
from collections import Counter
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark import SparkFiles
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sketchpress.llm.store import append_columns, dropped, kept, write_shared

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: Of alternatives that never begin alike, the most common come first.
PATTERN = r" ?\p{L}+| ?\p{N}+|'(?:[sdmt]|ll|ve|re)| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: The same for texts whose letters are all Latin and whose digits are ASCII, for the faster engine.
_LATIN = "A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f"
_LATIN_PATTERN = rf" ?[{_LATIN}]+| ?[0-9]+|'(?:[sdmt]|ll|ve|re)| ?[^\s{_LATIN}0-9]+|\s+(?!\S)|\s+"
LEXICON_WORDS = 1 << 16
_HELD_WORDS = 1 << 18
_PIECE = 1 << 20
_SHORT, _NONE = 40, 1 << 62
_SEAM = regex.compile(r"(?<=\p{L})(?= \p{L})")


def read_ranks(path: str = VOCABULARY) -> dict[bytes, int]:
    """Token bytes to id, from lines of a base64 token and its id; ids are also the order of merging."""
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}


class Merges:
    """The ids of single bytes, and for each pair of ids that join to a token, its id."""

    def __init__(self, ranks: dict[bytes, int]) -> None:
        self.ranks = ranks
        self.single = [ranks.get(bytes([b]), -1) for b in range(256)]
        get, pairs = ranks.get, {}
        for token, rank in ranks.items():
            for cut in range(1, len(token)):
                if (a := get(token[:cut])) is not None and (b := get(token[cut:])) is not None:
                    pairs[a << 32 | b] = rank
        self.pairs = pairs

    def merge(self, word: bytes) -> list[int]:
        """Ids of one word: of all neighbours that form a token, the pair of least id (leftmost first) merges, again and again."""
        if (whole := self.ranks.get(word)) is not None:
            return [whole]
        if len(word) > _SHORT:
            return _merge_long(word, self.ranks)
        get = self.pairs.get
        ids = [self.single[b] for b in word]
        joined = [get(a << 32 | b, _NONE) for a, b in zip(ids, ids[1:])]
        while joined and (least := min(joined)) != _NONE:
            i = joined.index(least)
            ids[i] = least
            del ids[i + 1], joined[i]
            if i < len(joined):
                joined[i] = get(least << 32 | ids[i + 1], _NONE)
            if i:
                joined[i - 1] = get(ids[i - 1] << 32 | least, _NONE)
        return ids


def _merge_long(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The same with a heap, for words where looking through all pairs each time takes long."""
    n = len(word)
    after, before, end = list(range(1, n + 1)), list(range(-1, n - 1)), list(range(1, n + 1))
    heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(word[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, stop = heapq.heappop(heap)
        j = after[i] if end[i] else n
        if j >= n or end[j] != stop:  # one of the two has merged since
            continue
        end[i], end[j], after[i] = stop, 0, after[j]
        if after[i] < n:
            before[after[i]] = i
            if (r := ranks.get(word[i : end[after[i]]])) is not None:
                heapq.heappush(heap, (r, i, end[after[i]]))
        if before[i] >= 0 and (r := ranks.get(word[before[i] : stop])) is not None:
            heapq.heappush(heap, (r, before[i], stop))
    out, i = [], 0
    while i < n:
        out.append(ranks[word[i : end[i]]])
        i = after[i]
    return out


def compile_lexicon(entries: dict[bytes, list[int]]) -> bytes:
    """The file of a lexicon: states, arcs (label, target, number to add), and the ids of the words in order."""
    known: dict[tuple, int] = {}
    states: list[tuple[bool, list[tuple[int, int]]]] = []
    words_below: list[int] = []

    def settle(node: list) -> int:
        """The number of the state that accepts just what this node does."""
        key = (node[0], tuple(node[1]))
        if key not in known:
            known[key] = len(states)
            states.append((node[0], node[1]))
            words_below.append(node[0] + sum(words_below[t] for _, t in node[1]))
        return known[key]

    ordered, path, last = sorted(entries), [[False, []]], b""
    for word in ordered:
        same = next((i for i, (x, y) in enumerate(zip(word, last)) if x != y), min(len(word), len(last)))
        for depth in range(len(last), same, -1):
            path[depth - 1][1].append((last[depth - 1], settle(path.pop())))
        path += [[False, []] for _ in range(len(word) - same)]
        path[-1][0] = True
        last = word
    for depth in range(len(last), 0, -1):
        path[depth - 1][1].append((last[depth - 1], settle(path.pop())))
    root = settle(path[0])

    first, labels, targets, adds = [0], bytearray(), [], []
    for final, arcs in states:
        add = int(final)
        for label, target in arcs:
            labels.append(label)
            targets.append(target)
            adds.append(add)
            add += words_below[target]
        first.append(len(labels))
    ids = [entries[w] for w in ordered]
    bounds = np.cumsum([0, *map(len, ids)])
    parts = [np.array(x, dtype="<i4").tobytes() for x in (first, targets, adds, bounds, [i for x in ids for i in x])]
    parts += [bytes(final for final, _ in states), bytes(labels)]
    return struct.pack("<9q", root, len(states), *map(len, parts)) + b"".join(parts)


class Lexicon:
    """A compiled lexicon over a buffer, which may be a mapped file."""

    def __init__(self, data) -> None:
        head = struct.unpack_from("<9q", data)
        view, at, parts = memoryview(data), 72, []
        for n in head[2:]:
            parts.append(view[at : at + n])
            at += n
        self._root, self.states = head[:2]
        self._first, self._targets, self._adds, self._bounds = (p.cast("i") for p in parts[:4])
        self._ids, self._final, self._labels = parts[4], parts[5], bytes(parts[6])

    def find(self, word: bytes) -> bytes | None:
        """The ids of a word as four bytes each; None where the lexicon lacks it."""
        state, number, first, adds, targets, find = self._root, 0, self._first, self._adds, self._targets, self._labels.find
        for label in word:
            at = find(label, first[state], first[state + 1])
            if at < 0:
                return None
            number += adds[at]
            state = targets[at]
        return bytes(self._ids[4 * self._bounds[number] : 4 * self._bounds[number + 1]]) if self._final[state] else None


class Encoder(dict):
    """Words of str to their ids as bytes, found in the lexicon or merged on first use, and decoded again then."""

    def __init__(self, merges: Merges, lexicon: Lexicon | None = None) -> None:
        super().__init__()
        self.merges, self.lexicon, self._split = merges, lexicon, splitter()
        self.tokens = token_list(merges.ranks)
        self.inexact: set[str] = set()

    def __missing__(self, word: str) -> bytes:
        data = word.encode("utf-8", "surrogatepass")
        ids = self.lexicon.find(data) if self.lexicon else None
        if ids is None:
            ids = array("i", self.merges.merge(data)).tobytes()
        if decode(memoryview(ids).cast("i"), self.tokens) != data:
            self.inexact.add(word)
        if len(self) >= _HELD_WORDS:
            self.clear()
        self[word] = ids
        return ids

    def encode(self, text: str) -> tuple[np.ndarray, bool]:
        """The ids, and whether they decode to the text: each of its words does, and the words make up the text."""
        parts, exact = [], True
        for piece in text_pieces(text):
            words = self._split(piece)
            parts.append(b"".join(map(self.__getitem__, words)))
            exact = exact and "".join(words) == piece and (not self.inexact or self.inexact.isdisjoint(words))
        return np.frombuffer(b"".join(parts), dtype="<i4"), exact


def splitter() -> Callable[[str], list[str]]:
    """The words of a text by PATTERN."""
    every, latin = regex.compile(PATTERN).findall, re.compile(_LATIN_PATTERN).findall
    beyond = re.compile(f"[^\x00-\x1b\x20-\x7f{_LATIN}]").search  # the engines differ on whether \x1c to \x1f are blanks
    return lambda text: every(text) if beyond(text) else latin(text)


def token_list(ranks: dict[bytes, int]) -> list[bytes]:
    """The bytes of each id."""
    tokens = [b""] * (max(ranks.values(), default=-1) + 1)
    for token, rank in ranks.items():
        tokens[rank] = token
    return tokens


def text_pieces(text: str) -> Iterator[str]:
    """The text in pieces of about a megabyte, cut where a word ends whatever follows; uncut where there is no such place."""
    at = 0
    while len(text) - at > _PIECE:
        seam = _SEAM.search(text, at + _PIECE)
        if not seam:
            break
        yield text[at : seam.start()]
        at = seam.start()
    yield text[at:]


def decode(ids: Iterable[int], tokens: list[bytes]) -> bytes:
    return b"".join(map(tokens.__getitem__, ids))


def word_counts(docs: DataFrame) -> DataFrame:
    """(word, n) over all texts, as the pattern splits them. Null and empty texts have no words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        split, counts = splitter(), Counter()

        def flush() -> pa.RecordBatch:
            words = [w.encode("utf-8", "surrogatepass") for w in counts]
            out = pa.RecordBatch.from_arrays([pa.array(words, pa.binary()), pa.array(list(counts.values()), pa.int64())], names=["word", "n"])
            counts.clear()
            return out

        for batch in batches:
            for text in batch.column(0):
                for piece in text_pieces(text.as_py() or ""):
                    counts.update(split(piece))
                if len(counts) > _HELD_WORDS:
                    yield flush()
        if counts:
            yield flush()

    return docs.select("text").mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def frequent_words(docs: DataFrame, words: int) -> list[bytes]:
    """The most frequent words of all texts, at most so many: all that occur more often than some number of times.

    Words of one count are all taken or all left out, so ties and the order of rows change nothing."""
    counts = kept(word_counts(docs))
    often = counts.groupBy("n").count().orderBy(F.desc("n")).limit(words + 1).collect()
    total, least = 0, 0
    for row in often:
        total += row["count"]
        if total > words:
            least = row.n
            break
    found = [bytes(r.word) for r in counts.where(F.col("n") > least).select("word").collect()]
    dropped(counts)
    return found


def build_lexicon(docs: DataFrame, vocabulary: str = VOCABULARY, words: int = LEXICON_WORDS) -> str:
    """Compile the most frequent words of all texts into a file in the shared folder; gives its path.

    Null and empty texts add nothing, repeated rows count as often as they stand there, texts of any length count
    whole; no documents give a lexicon without words. Other columns of docs play no part.
    """
    merges = Merges(read_ranks(vocabulary))
    data = compile_lexicon({word: merges.merge(word) for word in frequent_words(docs, words)})
    return write_shared(docs.sparkSession, f"lexicon-{hashlib.sha256(data).hexdigest()[:32]}", data)


def encode(docs: DataFrame, lexicon: str, vocabulary: str = VOCABULARY) -> DataFrame:
    """docs with ids, n_tokens and decodes, whether the ids give the text's bytes back; such input columns are replaced.

    A null text gives null ids, 0 tokens and decodes = true; an empty one gives no ids. Special tokens in a text are
    ordinary text. Repeated rows are encoded alike; a text of any length is encoded whole.
    """
    context = docs.sparkSession.sparkContext
    context.addFile(lexicon)  # executors fetch it from the shared folder, again where one is replaced
    name, merges = lexicon.rsplit("/", 1)[1], context.broadcast(Merges(read_ranks(vocabulary)))

    def make():
        with open(SparkFiles.get(name), "rb") as file:
            encoder = Encoder(merges.value, Lexicon(mmap.mmap(file.fileno(), 0, access=mmap.ACCESS_READ)))

        def compute(batch: pa.RecordBatch) -> list[pa.Array]:
            texts = batch.column("text").to_pylist()
            ids, right = zip(*((None, True) if t is None else encoder.encode(t) for t in texts))
            n = np.array([0 if i is None else len(i) for i in ids], dtype=np.int64)
            values = np.concatenate([np.zeros(0, dtype=np.int32), *(i for i in ids if i is not None)])
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(n)].astype(np.int32)), pa.array(values), mask=pa.array([i is None for i in ids]))
            return [lists, pa.array(n), pa.array(right)]

        return compute

    added = [T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("n_tokens", T.LongType()), T.StructField("decodes", T.BooleanType())]
    return append_columns(docs, added, make)
