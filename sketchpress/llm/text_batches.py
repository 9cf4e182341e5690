"""Vectorised word hashing over batches of documents.

A word is a maximal run of ASCII letters, ASCII digits and bytes above 0x7f of the UTF-8 text; ASCII letters
count in lower case. Everything else separates words. Null texts count as empty ones.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

PIECE_BYTES = 1 << 20
_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_WORD, _MARK = 1, 2
_KIND = np.full(256, _MARK, dtype=np.int8)
_KIND[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = _WORD
_KIND[[*range(0, 33), 127]] = 0
_POWERS = np.cumprod(np.full(4096, 0x9E3779B97F4A7C15 | 1, dtype=np.uint64), dtype=np.uint64)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser over 64 bits: every input bit reaches every output bit."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _cut(data: bytes) -> Iterator[tuple[int, bytes]]:
    """Pieces of about PIECE_BYTES that end between words wherever a word is shorter than a piece."""
    at = 0
    while at < len(data):
        end = min(len(data), at + PIECE_BYTES)
        if end < len(data):
            gaps = np.flatnonzero(_KIND[np.frombuffer(data, np.uint8, end - at, at)] == 0)
            if len(gaps) and gaps[-1] > 0:
                end = at + int(gaps[-1]) + 1
        yield at, data[at:end]
        at = end


def word_spans(data: bytes, marks: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash (uint64), start and end byte of each word of one buffer; with marks, of each run of punctuation too.

    With marks, the lowest bit of a hash tells punctuation (1) from words (0).
    """
    hashes, starts, ends = [], [], []
    for at, piece in _cut(data):
        raw = np.frombuffer(piece.translate(_LOWER), np.uint8)
        kind = np.zeros(len(raw) + 2, dtype=np.int8)
        kind[1:-1] = _KIND[raw]
        if not marks:
            kind[kind == _MARK] = 0
        edge = np.flatnonzero(kind[1:] != kind[:-1])
        lo, hi = edge[kind[edge + 1] > 0], edge[kind[edge] > 0]
        if not len(lo):
            continue
        offset = np.arange(len(raw), dtype=np.int64)
        first = np.zeros(len(raw), dtype=np.int64)
        first[lo] = lo
        np.maximum.accumulate(first, out=first)
        offset -= first
        offset &= 4095
        value = (raw.astype(np.uint64) + np.uint64(1)) * _POWERS[offset]
        value[kind[1:-1] == 0] = 0
        found = mix64(np.add.reduceat(value, lo) ^ (hi - lo).astype(np.uint64))
        if marks:
            found = (found & ~np.uint64(1)) | (kind[lo + 1] == _MARK)
        hashes.append(found)
        starts.append(lo + at)
        ends.append(hi + at)
    if not hashes:
        none = np.zeros(0, dtype=np.int64)
        return none.astype(np.uint64), none, none
    return np.concatenate(hashes), np.concatenate(starts), np.concatenate(ends)


def batch_words(texts: list[str | None], marks: bool = False) -> Iterator[tuple[int, list[bytes], np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Documents in groups of about a megabyte: (index of the first, their bytes, hashes, starts, ends, bounds).

    Document j of a group has the words bounds[j] to bounds[j + 1]; starts and ends count bytes of that document.
    """
    group: list[bytes] = []
    first = size = 0
    for i, text in enumerate(texts):
        data = (text or "").encode("utf-8", "surrogatepass")
        if group and size + len(data) > PIECE_BYTES:
            yield (first, group, *_hash_group(group, marks))
            group, first, size = [], i, 0
        group.append(data)
        size += len(data) + 1
    if group:
        yield (first, group, *_hash_group(group, marks))


def _hash_group(group: list[bytes], marks: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    hashes, starts, ends = word_spans(b"\n".join(group), marks)
    begin = np.cumsum([0, *(len(d) + 1 for d in group)], dtype=np.int64)
    bounds = np.searchsorted(starts, begin).astype(np.int64)
    shift = np.repeat(begin[:-1], np.diff(bounds))
    return hashes, starts - shift, ends - shift, bounds
