"""Vectorised work on the UTF-8 bytes of Arrow string columns: words, rolling hashes, shingles.

All hashes are 64-bit. Polynomial prefix sums (odd base, modulo 2**64) give the hash of any
byte range in constant time; a random value per byte and a final mix spread it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(BASE, -1, 1 << 64)
BYTE_VALUE = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) | U(1)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
NOT_WORD = np.ones(256, bool)  # all but ASCII letters, digits and the bytes of other characters
for _lo, _hi in ((48, 58), (65, 91), (97, 123), (128, 256)):
    NOT_WORD[_lo:_hi] = False
_powers = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> U(33))
    h = h * U(0xFF51AFD7ED558CCD)
    h ^= h >> U(33)
    h *= U(0xC4CEB9FE1A85EC53)
    h ^= h >> U(33)
    return h


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers["up"]) < n:
        size = 1 << (n - 1).bit_length()
        for name, factor in (("up", BASE), ("down", _INVERSE)):
            steps = np.full(size, factor, np.uint64)
            steps[0] = 1
            _powers[name] = np.cumprod(steps)
    return _powers["up"], _powers["down"]


def buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_null(column.type):
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    big = pa.large_binary()
    column = column.cast(pa.large_string()).cast(big) if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else column.cast(big)
    if column.null_count:
        column = pc.fill_null(column, b"")
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8) if offsets is not None else np.zeros(len(column) + 1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offs[0] : offs[-1]], offs - offs[0]


def slices(offs: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Row ranges of at most `most` bytes (a single longer row makes a range of its own)."""
    lo, n = 0, len(offs) - 1
    while lo < n:
        hi = int(np.searchsorted(offs, offs[lo] + most, side="right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, hi
        lo = hi


def prefix_sums(buf: np.ndarray) -> np.ndarray:
    up, _ = powers(len(buf) + 1)
    out = np.zeros(len(buf) + 1, np.uint64)
    np.cumsum(BYTE_VALUE[buf] * up[: len(buf)], out=out[1:])
    return out


def range_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    _, down = powers(len(sums))
    return mix((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64))


def word_bounds(buf: np.ndarray, offs: np.ndarray, between: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and row of each maximal run of bytes that don't stand between words."""
    n = len(buf)
    if not n:
        none = np.zeros(0, np.int64)
        return none, none, none
    solid = ~between[buf]
    edge = np.zeros(n + 1, bool)
    edge[offs] = True
    before = np.empty(n, bool)
    before[0], before[1:] = False, solid[:-1]
    after = np.empty(n, bool)
    after[-1], after[:-1] = False, solid[1:]
    start = np.flatnonzero(solid & (~before | edge[:n]))
    end = np.flatnonzero(solid & (~after | edge[1:])) + 1
    return start, end, np.searchsorted(offs[1:], start, side="right")


def word_hashes(buf: np.ndarray, offs: np.ndarray, between: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray]:
    """(hash, row) of every word with A-Z in lower case, in order."""
    buf = LOWER[buf]
    start, end, row = word_bounds(buf, offs, between)
    if not len(start):
        return np.zeros(0, np.uint64), row
    return range_hash(prefix_sums(buf), start, end), row


_PLACES = np.random.default_rng(77).integers(1, 1 << 63, 64, dtype=np.uint64) | U(1)


def shingle_sets(buf: np.ndarray, offs: np.ndarray, size: int) -> list[np.ndarray]:
    """Per row the sorted distinct hashes of its word shingles; fewer words make one shingle of all."""
    words, row = word_hashes(buf, offs)
    n = len(offs) - 1
    cuts = np.searchsorted(row, np.arange(n + 1))
    grams = np.zeros(0, np.uint64)
    if len(words) >= size:
        m = len(words) - size + 1
        grams = words[:m] * _PLACES[0]
        for j in range(1, size):
            grams = grams + words[j : m + j] * _PLACES[j]
        grams = mix(grams)
    out = []
    for i in range(n):
        lo, hi = cuts[i], cuts[i + 1]
        if hi - lo >= size:
            s = np.sort(grams[lo : hi - size + 1])
            out.append(s[np.concatenate(([True], s[1:] != s[:-1]))])
        elif hi > lo:
            whole = np.full(1, hi - lo, np.uint64) * U(0xD6E8FEB86659FD93)
            for j in range(lo, hi):
                whole += words[j : j + 1] * _PLACES[j - lo]
            out.append(mix(whole))
        else:
            out.append(np.zeros(0, np.uint64))
    return out
