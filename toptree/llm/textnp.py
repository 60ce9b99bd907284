"""Whole batches of text as numpy arrays: words, their hashes, and windows of them.

A batch's texts lie in one byte buffer. Word limits come from a table of white space, word
hashes from differences of one running polynomial sum (modulo 2**64, undone by the inverse
power at each word's start), so no Python loop touches words. Hashes depend on bytes alone and
agree between processes and runs. A null text counts as an empty one.

Limits and hashes are found in segments of SEGMENT bytes that end at a break, so a very long text
needs, besides its bytes, 24 bytes a word and the working space of one segment (about 40 bytes a
byte); only a single word longer than a segment needs that for its own length.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text treated at once; a longer text is treated alone.
BLOCK_BYTES = 1 << 19

#: Bytes whose words are looked for at once.
SEGMENT = 1 << 20

_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_BASE_INVERSE = pow(_BASE, -1, 1 << 64)

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True

#: Splits at everything but ASCII letters, digits and bytes of longer characters.
NOT_ALNUM = np.ones(256, bool)
for _lo, _hi in ((48, 58), (65, 91), (97, 123), (128, 256)):
    NOT_ALNUM[_lo:_hi] = False

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_powers: dict[str, np.ndarray] = {}


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    have = _powers.get("up")
    if have is None or len(have) < n + 1:
        size = max(n, BLOCK_BYTES) + 1
        tables = []
        for base in (_BASE, _BASE_INVERSE):
            steps = np.full(size, base, _U)
            steps[0] = 1
            tables.append(np.multiply.accumulate(steps))
        if size > 4 * BLOCK_BYTES:  # one very long text: don't keep its tables
            return tables[0], tables[1]
        _powers["up"], _powers["down"] = tables
    return _powers["up"], _powers["down"]


def mix(x: np.ndarray) -> np.ndarray:
    """Finalising mix of 64-bit values (each bit of the input moves about half of the output)."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


@dataclass
class Words:
    """The words of some texts. ``first[d]:first[d + 1]`` are the words of text d."""

    data: np.ndarray  # bytes of all texts
    offsets: np.ndarray  # where each text starts in data, and the end
    start: np.ndarray
    end: np.ndarray
    hash: np.ndarray
    first: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    @property
    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts)


def blocks(array: pa.Array | pa.ChunkedArray) -> Iterator[tuple[slice, np.ndarray, np.ndarray]]:
    """(rows, bytes, offsets) of runs of texts of about BLOCK_BYTES each."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    if pa.types.is_string(array.type) or pa.types.is_large_string(array.type):
        array = array.cast(pa.large_string())
    elif not pa.types.is_large_binary(array.type):
        array = array.cast(pa.large_binary())
    n = len(array)
    if not n:
        return
    if array.null_count:
        array = pc.fill_null(array, "" if pa.types.is_large_string(array.type) else b"")
    _, at, data = array.buffers()
    offsets = np.frombuffer(at, np.int64)[array.offset : array.offset + n + 1]
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + BLOCK_BYTES, "right")) - 1
        j = min(max(j, i + 1), n)
        yield slice(i, j), whole[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
        i = j


def split_words(data: np.ndarray, offsets: np.ndarray, breaks: np.ndarray = SPACE, lower: bool = False) -> Words:
    """Maximal runs of bytes that are no break, within each text."""
    if lower:
        data = LOWER[data]
    parts, at = [], 0
    while at < len(data) or not parts:
        end = _segment_end(data, at, breaks)
        edges = offsets[np.searchsorted(offsets, at) : np.searchsorted(offsets, end, "right")] - at
        start, stop, hashes = _split(data[at:end], edges, breaks)
        parts.append((start + at, stop + at, hashes))
        at = end
    start, end, hashes = (np.concatenate(x) if len(parts) > 1 else x[0] for x in zip(*parts, strict=True))
    return Words(data, offsets, start, end, hashes, np.searchsorted(start, offsets))


def _segment_end(data: np.ndarray, at: int, breaks: np.ndarray) -> int:
    """The end of the data, or the place after the first break past a segment from ``at``."""
    end = at + SEGMENT
    while end < len(data):
        hit = np.flatnonzero(breaks[data[end : end + SEGMENT]])
        if len(hit):
            return end + int(hit[0]) + 1
        end += SEGMENT
    return len(data)


def _split(data: np.ndarray, edges: np.ndarray, breaks: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    n = len(data)
    inside = ~breaks[data]
    edge = np.zeros(n + 1, bool)
    edge[edges] = True
    before = np.empty(n, bool)
    before[:1] = False
    before[1:] = inside[:-1]
    start = np.flatnonzero(inside & (~before | edge[:n]))
    after = np.empty(n, bool)
    after[n - 1 :] = False
    after[: n - 1] = inside[1:]
    end = np.flatnonzero(inside & (~after | edge[1:])) + 1
    up, down = _power_tables(n)
    total = np.zeros(n + 1, _U)
    np.cumsum((data.astype(_U) + _U(1)) * up[:n], out=total[1:])
    return start, end, mix((total[end] - total[start]) * down[start])


def windows(words: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of k words within a text, and the index of each run's first word."""
    n = len(words.hash)
    if n < k:
        return np.zeros(0, _U), np.zeros(0, np.int64)
    limit = np.repeat(words.first[1:], words.counts)
    at = np.flatnonzero(np.arange(n) + k <= limit)
    return _combine(words.hash, at, range(k)), at


def _weights(n: int) -> np.ndarray:
    """Odd factors without a linear relation, so that no exchange of words keeps a weighted sum."""
    return mix(np.arange(1, n + 1, dtype=_U) * _U(0x9E3779B97F4A7C15)) | _U(1)


def _combine(hashes: np.ndarray, at: np.ndarray, gaps) -> np.ndarray:
    total = np.zeros(len(at), _U)
    for gap, factor in zip(gaps, _weights(len(gaps)), strict=True):
        total += hashes[at + gap] * factor
    return mix(total + _U(len(gaps)))


def grams(words: Words, gaps: tuple[int, ...], salt: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words at ``i + gap`` for each i, and i; (0, 1) are bigrams, (0, 2) skip one."""
    n, reach = len(words.hash), gaps[-1] + 1
    if n < reach:
        return np.zeros(0, _U), np.zeros(0, np.int64)
    limit = np.repeat(words.first[1:], words.counts)
    at = np.flatnonzero(np.arange(n) + reach <= limit)
    return _combine(words.hash, at, gaps) ^ _U(salt), at


def whole(words: Words, d: int) -> int:
    """Hash of the whole word sequence of text d, of any length."""
    h = words.hash[words.first[d] : words.first[d + 1]]
    return int(mix(np.array([(h * _weights(len(h))).sum(dtype=_U) + _U(len(h))], _U))[0])


def shingle_sets(words: Words, k: int) -> Iterator[np.ndarray]:
    """Per text the sorted distinct hashes of its k-word runs.

    A text of fewer than k words, but one at least, has the one run of all its words; a text
    without words has none.
    """
    hashes, at = windows(words, k)
    limits = np.searchsorted(at, words.first)
    for d, n in enumerate(words.counts):
        if n >= k:
            h = np.sort(hashes[limits[d] : limits[d + 1]])
            keep = np.ones(len(h), bool)
            np.not_equal(h[1:], h[:-1], out=keep[1:])
            yield h[keep]
        elif n:
            yield np.array([whole(words, d)], _U)
        else:
            yield np.zeros(0, _U)
