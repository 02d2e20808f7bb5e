"""Vectorised features of whole texts: hashed character n-grams and words by numpy.

Texts of a slice are laid end to end as code points, each between two spaces, so one pass of array
operations serves all of them.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa

from .common import utf8

ODD = np.uint64(0x9E3779B97F4A7C15)
SPACE = 32


@functools.cache
def letters() -> np.ndarray:
    """For each code point whether it is a letter."""
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)


@functools.cache
def lower() -> np.ndarray:
    """Lower case of each code point where that is one code point; what is no letter gives a space."""
    out = np.full(0x110000, SPACE, np.uint32)
    for c in np.flatnonzero(letters()).tolist():
        low = chr(c).lower()
        out[c] = ord(low) if len(low) == 1 else c
    return out


def code_points(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Code points of the texts, a space before, between and after; text i is at ends[i]+1 .. ends[i+1]."""
    raw, offsets = utf8(texts)
    spaced = np.full(len(raw) + len(offsets), SPACE, np.uint8)
    at = np.ones(len(spaced), bool)
    ends = offsets + np.arange(len(offsets))
    at[ends] = False
    spaced[at] = raw
    first = (spaced & 0xC0) != 0x80
    where = np.cumsum(first) - 1
    points = np.frombuffer(spaced.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
    return points, where[ends]


def mixed(h: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit values."""
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(29))


def ngrams(points: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all n-grams without a space inside (one may open or close it), and their places."""
    if len(points) < n:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    wide = points.astype(np.uint64)
    m = len(points) - n + 1
    h = np.full(m, n, np.uint64)
    inside = np.ones(m, bool)
    solid = points != SPACE
    for j in range(n):
        h = h * ODD + wide[j : j + m]
        if 0 < j < n - 1:
            inside &= solid[j : j + m]
    at = np.flatnonzero(inside)
    return mixed(h[at]), at


def words(points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs without white space (code points up to 32), and where they begin."""
    solid = points > SPACE
    edge = np.flatnonzero(np.diff(solid.astype(np.int8), prepend=0, append=0))
    a, b = edge[::2], edge[1::2]
    if not len(a):
        return np.zeros(0, np.uint64), a
    # sum of code * ODD^place over the word, brought to place 0 by the inverse power
    power = np.full(len(points), ODD, np.uint64)
    power[0] = 1
    power = np.cumprod(power)
    back = np.full(len(points), pow(int(ODD), -1, 1 << 64), np.uint64)
    back[0] = 1
    back = np.cumprod(back)
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(points.astype(np.uint64) * power)])
    return mixed((total[b] - total[a]) * back[a] + np.uint64(7)), a


def owners(at: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Which text each place belongs to (an n-gram may start at the space before its text)."""
    return np.minimum(np.searchsorted(ends, at, "right") - 1, len(ends) - 2)


def sums(values: np.ndarray, of: np.ndarray, n: int) -> np.ndarray:
    """Sum of the values of each of n texts."""
    return np.bincount(of, values, n)
