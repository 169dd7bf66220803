"""Hashes of words and word windows for whole Arrow batches, without a Python object for each word.

Words are maximal runs of bytes other than blank and 9 to 13, with A-Z lower-cased; in UTF-8 these bytes never occur
inside other characters. A word's 64-bit hash is a sum of table entries of its bytes times powers by place, finished by
a mixing function.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK = 1 << 20
SLICE = 500  # texts held at once
_RNG = np.random.default_rng(7_919)
_TABLE = _RNG.integers(1, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1)
_TABLE[65:91] = _TABLE[97:123]
_POWER = np.cumprod(np.full(1 << 16, 0x9E3779B97F4A7C15, np.uint64))
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[32, *range(9, 14)]] = True
_PLACE = _RNG.integers(1, 1 << 63, 8, np.uint64) * np.uint64(2) + np.uint64(1)


def slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE) -> Iterator[pa.RecordBatch]:
    """The batches in pieces of few rows, so that what is made from a piece stays small."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _chunk_words(data: np.ndarray, opens: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of ``data`` and their starts; at the places ``opens`` a text begins."""
    inside = ~_IS_SPACE[data]
    at = np.flatnonzero(inside)
    if not len(at):
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    begins = np.empty(len(at), bool)
    begins[0] = True
    begins[1:] = np.diff(at) > 1
    if len(opens):
        begin_at = np.zeros(len(data) + 1, bool)
        begin_at[opens] = True
        begins |= begin_at[at]
    first = np.flatnonzero(begins)
    length = np.diff(np.append(first, len(at)))
    place = np.arange(len(at)) - np.repeat(first, length)
    value = _TABLE[data[at]] * _POWER[place & 0xFFFF]
    if length.max() > 0xFFFF:
        value *= ((place >> 16) * 2 + 1).astype(np.uint64)
    return mix(np.add.reduceat(value, first) + length.astype(np.uint64)), at[first]


def words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of all texts in order, and bounds: text i has hashes[bounds[i]:bounds[i + 1]]. Null has none."""
    texts = (texts.fill_null("") if texts.null_count else texts).cast(pa.large_string())
    n = len(texts)
    if not n:
        return np.empty(0, np.uint64), np.zeros(1, np.int64)
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + n + 1]
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)
    at, end, hashes, starts = int(offsets[0]), int(offsets[-1]), [], []
    while at < end:
        stop = min(at + CHUNK, end)
        while stop < end:  # on to the next space or text
            ahead = data[stop : min(stop + 65_536, end)]
            gap = np.flatnonzero(_IS_SPACE[ahead])
            limit = int(offsets[np.searchsorted(offsets, stop)])
            cut = min(stop + int(gap[0]) if len(gap) else end, limit)
            stop = cut if len(gap) or limit <= stop + len(ahead) else stop + len(ahead)
            if len(gap) or limit <= stop:
                break
        opens = offsets[np.searchsorted(offsets, at) : np.searchsorted(offsets, stop)] - at
        h, s = _chunk_words(data[at:stop], opens)
        hashes.append(h)
        starts.append(s + at)
        at = stop
    hashes, starts = (np.concatenate(x) if x else np.empty(0, t) for x, t in ((hashes, np.uint64), (starts, np.int64)))
    return hashes, np.searchsorted(starts, offsets)


def windows(hashes: np.ndarray, size: int) -> np.ndarray:
    """Hashes of all runs of ``size`` words (one for shorter input, of all its words)."""
    if not len(hashes):
        return hashes
    size = min(size, len(hashes))
    n = len(hashes) - size + 1
    out = np.full(n, size, np.uint64)
    for j in range(size):
        out += hashes[j : j + n] * _PLACE[j]
    return mix(out)
