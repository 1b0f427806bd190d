"""Word shingles as 64-bit hashes, and fast similarity sketches of their sets."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash

from .common import words_of

#: Odd multipliers of a public 64-bit mixing function.
M1, M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
STEP = 0x9E3779B97F4A7C15


def mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    x = x + np.uint64(((seed + 1) * STEP) & 0xFFFFFFFFFFFFFFFF)
    x = (x ^ (x >> np.uint64(30))) * M1
    x = (x ^ (x >> np.uint64(27))) * M2
    return x ^ (x >> np.uint64(31))


def shingle_sets(column: pa.Array, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Each row's distinct k-word shingles as sorted hashes one row after the other, and where each row's begin.

    A row of fewer words has its whole sequence as one shingle; a row without words has none.
    """
    distinct, index, starts = words_of(column)
    codes = np.fromiter((xxhash.xxh3_64_intdigest(w.encode()) for w in distinct), np.uint64, len(distinct))[index] if len(index) else np.zeros(0, np.uint64)
    sizes = np.diff(starts)
    count = np.where(sizes >= k, sizes - k + 1, sizes > 0)
    row = np.repeat(np.arange(len(sizes)), count)
    first = np.repeat(starts[:-1] - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
    out = np.zeros(len(first), dtype=np.uint64)
    ends = starts[1:][row]
    for j in range(k):
        at = first + j
        ok = at < ends
        out[ok] = mix(out[ok] ^ codes[at[ok]], j)
    order = np.lexsort((out, row))
    out, row = out[order], row[order]
    new = np.ones(len(out), dtype=bool)
    new[1:] = (out[1:] != out[:-1]) | (row[1:] != row[:-1])
    out, row = out[new], row[new]
    return out, np.searchsorted(row, np.arange(len(sizes) + 1))


def digests(sets: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A 128-bit digest of each set, in two halves."""
    halves = []
    for seed in (101, 202):
        total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(mix(sets, seed), dtype=np.uint64)))
        halves.append((total[offsets[1:]] - total[offsets[:-1]]).view(np.int64))
    return halves[0], halves[1]


def sketches(sets: np.ndarray, offsets: np.ndarray, t: int) -> np.ndarray:
    """A row of t values for each set; two sets agree in a coordinate with a chance equal to their similarity.

    In each of the first t rounds every element is thrown into one of t bins, a bin keeps the least value that reached it
    in the first round that reached it. Round t + j throws everything into bin j, so no bin of a set that is not
    empty stays empty. Most sets are done after one round; only those with an empty bin go on.
    """
    rows = len(offsets) - 1
    out = np.full(rows * t, np.iinfo(np.uint64).max, dtype=np.uint64)
    sizes = np.diff(offsets)
    row = np.repeat(np.arange(rows), sizes)
    values = sets
    open_ = np.repeat(sizes > 0, t)
    none = np.uint64(np.iinfo(np.uint64).max)
    for turn in range(2 * t):
        if not len(values):
            break
        h = mix(values, 1000 + turn)
        if turn < t:
            key, got = row * t + (h % np.uint64(t)).astype(np.int64), h
        else:
            key, got = row * t + (turn - t), h
        reached = np.full(rows * t, none, dtype=np.uint64)
        np.minimum.at(reached, key, got)
        fill = open_ & (reached != none)
        out[fill] = mix(reached[fill], turn)  # equal values of different rounds must not agree
        open_ &= ~fill
        left = open_.reshape(rows, t).any(axis=1)
        keep = left[row]
        values, row = values[keep], row[keep]
    return out.reshape(rows, t)


def bands(sketch: np.ndarray, rows: int) -> np.ndarray:
    """One 64-bit value for each run of ``rows`` coordinates."""
    n, t = sketch.shape
    parts = sketch.reshape(n, t // rows, rows)
    out = np.zeros((n, t // rows), dtype=np.uint64)
    for j in range(rows):
        out = mix(out ^ parts[:, :, j], 500 + j)
    return out.view(np.int64)
