"""Vectorised hashing of bytes, words and word shingles over Arrow text buffers.

Prefix sums of a polynomial in an odd base modulo 2^64 give the hash of any byte
range by one subtraction and one multiplication; a finaliser mixes the bits.
"""

from __future__ import annotations

import numpy as np

U = np.uint64
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
BASE = 0x9E3779B97F4A7C15 | 1


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit words (the public splitmix64 constants)."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
        return x ^ (x >> U(31))


def byte_codes(fold_case: bool) -> np.ndarray:
    codes = mix(np.arange(1, 257, dtype=U) * U(0x632BE59BD9B4E019))
    if fold_case:
        codes[65:91] = codes[97:123]
    return codes


class Powers:
    """Powers of the base and of its inverse, grown on demand."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, U)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = 1 << max(16, int(n - 1).bit_length())
            with np.errstate(over="ignore"):
                self.up = np.cumprod(np.concatenate([[U(1)], np.full(size - 1, BASE, U)]))
                self.down = np.cumprod(np.concatenate([[U(1)], np.full(size - 1, pow(BASE, -1, 1 << 64), U)]))
        return self.up[:n], self.down[:n]


class Ranges:
    """Hashes of byte ranges of one buffer."""

    def __init__(self, data: np.ndarray, powers: Powers, fold_case: bool = False) -> None:
        up, self.down = powers.upto(len(data) + 1)
        self.sums = np.zeros(len(data) + 1, U)
        with np.errstate(over="ignore"):
            np.cumsum(byte_codes(fold_case)[data] * up[: len(data)], out=self.sums[1:])

    def __call__(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return mix((self.sums[stop] - self.sums[start]) * self.down[start])


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, stop and row of every run of bytes that are not white space; runs end with their text."""
    solid = ~SPACE[data]
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    edge = offsets[(offsets > 0) & (offsets < len(data))]
    first[edge] = solid[edge]
    start = np.flatnonzero(first)
    last = solid.copy()
    last[:-1] &= ~solid[1:]
    last[edge - 1] = solid[edge - 1]
    stop = np.flatnonzero(last) + 1
    return start, stop, np.searchsorted(offsets, start, "right") - 1


def word_hashes(data: np.ndarray, start: np.ndarray, stop: np.ndarray, powers: Powers, most: int = 1 << 20) -> np.ndarray:
    """Hash of every word; words are taken some `most` bytes at a time, so a very long text needs no sums of its whole length."""
    if len(data) <= most:
        return Ranges(data, powers)(start, stop)
    out, low = np.empty(len(start), U), 0
    while low < len(start):
        high = max(low + 1, int(np.searchsorted(stop, start[low] + most, "right")))
        at = start[low]
        out[low:high] = Ranges(data[at : stop[high - 1]], powers)(start[low:high] - at, stop[low:high] - at)
        low = high
    return out


def shingles(data: np.ndarray, offsets: np.ndarray, powers: Powers, k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hash and row of every k-word shingle; a text of 1 to k-1 words is one shingle of all its words."""
    rows = len(offsets) - 1
    start, stop, row = word_bounds(data, offsets)
    if not len(start):
        return np.zeros(0, U), np.zeros(0, np.int64)
    words = word_hashes(data, start, stop, powers)
    count = np.bincount(row, minlength=rows)
    begin = np.concatenate([[0], np.cumsum(count)[:-1]])
    many = np.where(count >= k, count - k + 1, (count > 0).astype(count.dtype))
    owner = np.repeat(np.arange(rows), many)
    within = np.arange(len(owner)) - np.repeat(np.concatenate([[0], np.cumsum(many)[:-1]]), many)
    first = begin[owner] + within
    end = begin[owner] + count[owner]
    total = np.zeros(len(owner), U)
    with np.errstate(over="ignore"):
        for j in range(k):
            at = first + j
            here = at < end
            total = total * U(0xD6E8FEB86659FD93 | 1) + np.where(here, words[np.minimum(at, len(words) - 1)], U(0))
    return mix(total), owner


def counted(values: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (row, value) with their counts, rows ascending."""
    order = np.lexsort((values, row))
    v, r = values[order], row[order]
    new = np.ones(len(v), bool)
    new[1:] = (v[1:] != v[:-1]) | (r[1:] != r[:-1])
    at = np.flatnonzero(new)
    return v[at], r[at], np.diff(np.concatenate([at, [len(v)]]))
