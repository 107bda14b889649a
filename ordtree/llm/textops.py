"""Vectorised word splitting and hashing over the bytes of an Arrow text column.

A word's hash is a polynomial over its bytes, taken from one running sum, so a
batch of documents costs a few numpy passes and no Python loop over words. All
hashes are 64 bits wide and the same in every process.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
_MASK = (1 << 64) - 1
_BASE = 0x9E3779B97F4A7C15  # odd, so it has an inverse modulo 2**64
_INVERSE = pow(_BASE, -1, 1 << 64)
BLOCK = 1 << 20
SLICE = 1 << 20

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def byte_class(codes) -> np.ndarray:
    out = np.zeros(256, bool)
    out[list(codes)] = True
    return out


#: Separators of words `[^\x20\x09-\x0D]+`.
BLANK = byte_class([0x20, *range(0x09, 0x0E)])
NEWLINE = byte_class([0x0A])
#: Separators of words `[^\x00-\x2F\x3A-\x60\x7B-\x7F]+` once A-Z are lower case.
NOT_ALNUM = byte_class([*range(0x00, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x80)])


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


@lru_cache(maxsize=1)
def _byte_values() -> tuple[np.ndarray, np.ndarray]:
    plain = mix(np.arange(1, 257, dtype=U64) * U64(0xD1342543DE82EF95)) | U64(1)
    return plain, plain[LOWER]


_POWERS: list[np.ndarray] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        size = max(n, BLOCK + 1)
        _POWERS[:] = []
        for base in (_BASE, _INVERSE):
            out = np.ones(size, U64)
            k = 1
            while k < size:
                m = min(k, size - k)
                out[k : k + m] = out[:m] * U64(pow(base, k, 1 << 64))
                k += m
            _POWERS.append(out)
    return _POWERS[0], _POWERS[1]


class Words:
    """Words of consecutive documents: byte ranges, hashes, and where each document's words begin."""

    __slots__ = ("start", "end", "hash", "first")

    def __init__(self, start, end, hash_, first):
        self.start, self.end, self.hash, self.first = start, end, hash_, first

    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts())


def split_words(data: np.ndarray, offsets: np.ndarray, sep: np.ndarray, lower: bool = False, prefix: int = 0) -> Words:
    """Words of the documents ``data[offsets[i]:offsets[i + 1]]``; no word crosses documents.

    ``prefix`` > 0 hashes only the first so many bytes of each word. Long inputs are
    hashed in blocks cut between words, so memory beside the words stays bounded.
    """
    n = len(data)
    starts, ends, hashes = [], [], []
    table = _byte_values()[int(lower)]
    bounds = offsets[(offsets > 0) & (offsets < n)]
    lo = 0
    while lo < n:
        hi = min(n, lo + BLOCK)
        if hi < n:
            cut = _last_cut(data, bounds, lo, hi, sep)
            while cut is None:
                step = hi
                hi = min(n, hi + BLOCK)
                cut = n if hi == n else _last_cut(data, bounds, step, hi, sep)
            hi = cut
        part = data[lo:hi]
        inside = ~sep[part]
        s = inside.copy()
        s[1:] &= ~inside[:-1]
        e = inside.copy()
        e[:-1] &= ~inside[1:]
        own = bounds[np.searchsorted(bounds, lo, "left") : np.searchsorted(bounds, hi, "left")] - lo
        s[own] = inside[own]
        own = own[own > 0]
        e[own - 1] = inside[own - 1]
        s, e = np.flatnonzero(s), np.flatnonzero(e) + 1
        power, inverse = _powers(len(part) + 1)
        total = np.empty(len(part) + 1, U64)
        total[0] = 0
        np.cumsum(table[part] * power[: len(part)], out=total[1:])
        stop = np.minimum(e, s + prefix) if prefix else e
        hashes.append(mix((total[stop] - total[s]) * inverse[s]))
        starts.append(s + lo)
        ends.append(e + lo)
        lo = hi
    empty = np.empty(0, np.int64)
    start = np.concatenate(starts) if starts else empty
    end = np.concatenate(ends) if ends else empty
    hash_ = np.concatenate(hashes) if hashes else np.empty(0, U64)
    return Words(start, end, hash_, np.searchsorted(start, offsets, "left"))


def range_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of byte ranges that follow one another, computed in blocks of ranges."""
    out = np.empty(len(starts), U64)
    table = _byte_values()[0]
    i = 0
    while i < len(starts):
        j = max(i + 1, int(np.searchsorted(ends, starts[i] + BLOCK, "right")))
        lo = starts[i]
        part = data[lo : ends[j - 1]]
        power, inverse = _powers(len(part) + 1)
        total = np.empty(len(part) + 1, U64)
        total[0] = 0
        np.cumsum(table[part] * power[: len(part)], out=total[1:])
        s = starts[i:j] - lo
        out[i:j] = mix((total[ends[i:j] - lo] - total[s]) * inverse[s])
        i = j
    return out


def _last_cut(data, bounds, lo: int, hi: int, sep) -> int | None:
    """The last place in (lo, hi] where a block may end: a document's start, or just behind a separator."""
    k = np.searchsorted(bounds, hi, "right")
    best = int(bounds[k - 1]) if k and bounds[k - 1] > lo else None
    back = lo if best is None else best
    for top in range(hi, back, -65536):
        at = np.flatnonzero(sep[data[max(back, top - 65536) : top]])
        if len(at):
            return max(back, top - 65536) + int(at[-1]) + 1
    return best


_SHINGLE = [U64(x) for x in (0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3, 0x1D8E4E27C47D124F, 0xEB44ACCAB455D165, 0x9C6E6877736C46E3, 0xA24BAED4963EE407, 0x9FB21C651E98DF25)]


def windows(hashes: np.ndarray, size: int) -> np.ndarray:
    """A hash of each run of ``size`` words (at most 10) in one sequence."""
    n = len(hashes) - size + 1
    if n <= 0:
        return np.empty(0, U64)
    out = hashes[:n] * _SHINGLE[0]
    for i in range(1, size):
        out += hashes[i : i + n] * _SHINGLE[i]
    return mix(out)


def whole(hashes: np.ndarray) -> np.ndarray:
    """One hash of a whole short sequence, apart from those of all windows."""
    h = len(hashes) + 1
    for x in hashes.tolist():
        h = ((h ^ x) * 0xFF51AFD7ED558CCD + 0x2545F4914F6CDD1D) & _MASK
    return mix(np.array([h], U64))


def shingle_set(hashes: np.ndarray, size: int = 5) -> np.ndarray:
    """Sorted distinct shingles of a word sequence; a shorter one counts as one shingle, none as the empty set."""
    if len(hashes) == 0:
        return np.empty(0, U64)
    return whole(hashes) if len(hashes) < size else np.unique(windows(hashes, size))


def text_slices(column: pa.Array, limit: int = SLICE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Yield (first row, end row, bytes, offsets) of runs of rows with about ``limit`` bytes; null counts as empty."""
    if pa.types.is_string(column.type) or pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string()).cast(pa.large_binary())
    else:
        column = column.cast(pa.large_binary())
    column = pc.fill_null(column, b"")
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.empty(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        yield lo, hi, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


def per_document(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sum a flag or number of each byte or word over the documents between ``offsets``."""
    total = np.empty(len(values) + 1, np.int64)
    total[0] = 0
    np.cumsum(values, out=total[1:])
    return total[offsets[1:]] - total[offsets[:-1]]
