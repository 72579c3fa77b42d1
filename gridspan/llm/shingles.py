"""Word shingles of texts as 64-bit numbers, in NumPy over Arrow buffers.

A word's number is a polynomial of its lower-cased bytes, scrambled; a shingle's number combines
those of its words. Two different shingles of one pair of documents get the same number with a
probability below 2**-60.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from .common import mix64, text_slices, word_bounds

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_seeded = np.arange(1, 257, dtype=np.uint64)
BYTE_NUMBER = mix64(_seeded * np.uint64(0x9E3779B97F4A7C15))
BASE = 0x9E3779B97F4A7C15 | 1
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and its inverse modulo 2**64, for i below n."""
    if len(_powers.get("up", ())) < n:
        size = max(n, 1 << 16)
        with np.errstate(over="ignore"):
            for name, base in (("up", BASE), ("down", pow(BASE, -1, 1 << 64))):
                row = np.full(size, np.uint64(base & (2**64 - 1)))
                row[0] = 1
                _powers[name] = np.multiply.accumulate(row)
    return _powers["up"][:n], _powers["down"][:n]


def rolling(data: np.ndarray) -> np.ndarray:
    """Prefix sums of byte numbers (or given numbers) times powers; hash of [a, b) is (P[b] - P[a]) * down[a]."""
    out = np.zeros(len(data) + 1, np.uint64)
    numbers = BYTE_NUMBER[data] if data.dtype == np.uint8 else data
    with np.errstate(over="ignore"):
        np.cumsum(numbers * powers(len(data) + 1)[0][: len(data)], out=out[1:])
    return out


def word_numbers(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A number for each word of the bytes, without case of A-Z."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    sums, down = rolling(LOWER[data]), powers(len(data) + 1)[1]
    with np.errstate(over="ignore"):
        return mix64((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def shingle_sets(column: pa.Array, width: int = 5) -> Iterator[tuple[int, np.ndarray]]:
    """(row, sorted distinct shingle numbers) of each row; fewer words than width make one shingle."""
    salt = mix64(np.arange(11, 11 + width, dtype=np.uint64)) | np.uint64(1)
    for lo, hi, data, offsets in text_slices(column):
        starts, ends = word_bounds(data, offsets)
        with np.errstate(over="ignore"):
            word = word_numbers(data, starts, ends)
            n = max(0, len(word) - width + 1)
            all_of = np.zeros(n, np.uint64)
            for k in range(width):
                all_of += word[k : k + n] * salt[k]
            all_of = mix64(all_of)
            at = np.searchsorted(starts, offsets)
            for row in range(hi - lo):
                a, b = at[row], at[row + 1]
                if b - a >= width:
                    s = np.sort(all_of[a : b - width + 1])
                    if len(s) > 1:
                        s = s[np.concatenate([[True], s[1:] != s[:-1]])]
                elif b > a:
                    s = mix64((word[a:b] * salt[: b - a]).sum(keepdims=True) + np.uint64(b - a) * np.uint64(0xA0761D6478BD642F))
                else:
                    s = np.zeros(0, np.uint64)
                yield lo + row, s
