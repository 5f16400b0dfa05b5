"""Vectorised scans over the concatenated UTF-8 bytes of many texts.

Every function takes `data` (uint8) and `off` (n + 1 offsets of n texts); nothing
it returns crosses a text's end. Hashes are 64-bit, with fixed random tables.
"""

from __future__ import annotations

import numpy as np

_rng = np.random.default_rng(20240607)
BYTE_VALUE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BASE = np.uint64(0x9E3779B97F4A7C15 | 5)
BASE_INV = np.uint64(pow(int(BASE), -1, 1 << 64))
_powers = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}

SPACES = np.zeros(256, bool)
SPACES[[0x20, *range(0x09, 0x0E)]] = True
#: Bytes 0-2F, 3A-60 and 7B-7F part words once A-Z are lower-cased.
NOT_ALNUM = np.zeros(256, bool)
NOT_ALNUM[[*range(0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x80)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (two multiplications, three shifts); returns a new array."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def powers(kind: str, n: int) -> np.ndarray:
    have = _powers[kind]
    if len(have) < n:
        steps = np.full(max(n, 2 * len(have)), BASE if kind == "up" else BASE_INV, np.uint64)
        steps[0] = 1
        have = _powers[kind] = np.multiply.accumulate(steps)
    return have[:n]


def prefix_sums(data: np.ndarray) -> np.ndarray:
    """Sums that span_hash() takes differences of; one more entry than bytes."""
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(BYTE_VALUE[data] * powers("up", len(data)), out=out[1:])
    return out


def span_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of each data[start:end], the same wherever those bytes stand; the length takes part."""
    down = powers("down", len(sums))
    return mix((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def words(data: np.ndarray, off: np.ndarray, breaks: np.ndarray = SPACES) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each word, and how many words each text has."""
    inside = np.zeros(len(data) + 2, bool)
    np.logical_not(breaks[data], out=inside[1:-1])
    begins = inside[1:-1] & ~inside[:-2]
    ends = inside[1:-1] & ~inside[2:]
    cut = off[1:-1]
    cut = cut[(cut > 0) & (cut < len(data))]
    begins[cut] = inside[1:-1][cut]
    ends[cut - 1] = inside[1:-1][cut - 1]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    return start, end, np.diff(np.searchsorted(start, off))


def owners(counts: np.ndarray) -> np.ndarray:
    return np.repeat(np.arange(len(counts)), counts)


def shingles(word_hash: np.ndarray, counts: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash and text of each run of k words; a text of fewer words, but not none, is one run."""
    n, doc = len(word_hash), owners(counts)
    odd = np.uint64(0xC2B2AE3D27D4EB4F)
    if n >= k:
        run = np.zeros(n - k + 1, np.uint64)
        for j in range(k):
            run *= odd
            run += word_hash[j : n - k + 1 + j]
        ok = doc[: n - k + 1] == doc[k - 1 :]
        run, of = mix(run[ok]), doc[: n - k + 1][ok]
    else:
        run, of = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    few = np.flatnonzero((counts > 0) & (counts < k))
    if len(few):
        first = np.concatenate(([0], np.cumsum(counts)))
        short = np.zeros(len(few), np.uint64)
        for j in range(k - 1):
            has = counts[few] > j
            short[has] = short[has] * odd + word_hash[first[few][has] + j]
        short = mix(short ^ (counts[few].astype(np.uint64) << np.uint64(56)) ^ np.uint64(0x5851F42D4C957F2D))
        run, of = np.concatenate((run, short)), np.concatenate((of, few))
    return run, of


def distinct_by_text(values: np.ndarray, of: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values of each text, ascending, one text after the other, and their counts."""
    order = np.lexsort((values, of))
    values, of = values[order], of[order]
    new = np.ones(len(values), bool)
    new[1:] = (values[1:] != values[:-1]) | (of[1:] != of[:-1])
    return values[new], np.bincount(of[new], minlength=n)


def run_sums(values: np.ndarray) -> np.ndarray:
    """As prefix_sums(), over 64-bit values such as word hashes."""
    out = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * powers("up", len(values)), out=out[1:])
    return out
