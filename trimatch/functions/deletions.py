"""Strings that are a few edits apart, by what is left of them when code points are deleted.

Two strings within r edits (insertions, deletions, replacements) become equal when at most r suitable code points are deleted from each: a replaced
one from both, a deleted or inserted one from the string that has it. So strings within r edits share a hash among those of all their deletions."""

from __future__ import annotations

from itertools import combinations

import numpy as np

_MIX = np.uint64(0x9E3779B97F4A7C15)


def _hashes(codes: np.ndarray) -> np.ndarray:
    """64-bit hashes of the rows of codes (one string a row, all of one length)."""
    h = np.full(len(codes), codes.shape[1] + 1, dtype=np.uint64)
    with np.errstate(over="ignore"):
        for c in codes.T:
            h = (h ^ (c.astype(np.uint64) + np.uint64(1))) * _MIX
            h ^= h >> np.uint64(29)
    return h


def deletions(strings: list[str], radius: int) -> tuple[np.ndarray, np.ndarray]:
    """(hash, place in strings) of each string without any 0 to radius of its code points."""
    lengths = np.array([len(x) for x in strings], dtype=np.int64)
    found, places = [], []
    for n in np.unique(lengths).tolist():
        at = np.flatnonzero(lengths == n)
        codes = np.frombuffer("".join(strings[i] for i in at).encode("utf-32-le", "surrogatepass"), dtype=np.uint32).reshape(len(at), n)
        for k in range(min(radius, n) + 1):
            for gone in combinations(range(n), k):
                found.append(_hashes(np.delete(codes, gone, axis=1)))
                places.append(at)
    return np.concatenate(found or [np.zeros(0, np.uint64)]), np.concatenate(places or [np.zeros(0, np.int64)])


def padded(strings: list[str], width: int) -> tuple[np.ndarray, np.ndarray]:
    """(code points column by column, 0 beyond a string's end; lengths)."""
    lengths = np.array([len(x) for x in strings], dtype=np.int64)
    out = np.zeros((width, len(strings)), dtype=np.uint32)
    flat = np.frombuffer("".join(strings).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    row = np.repeat(np.arange(len(strings)), lengths)
    out[np.arange(len(flat)) - np.repeat(np.cumsum(lengths) - lengths, lengths), row] = flat
    return out, lengths


def few_edits(a: np.ndarray, m: np.ndarray, b: np.ndarray, n: np.ndarray, radius: int) -> np.ndarray:
    """Edit distances of pairs of strings (columns of code points a, b with lengths m, n), radius + 1 for all above the radius. Only the cells within
    the radius of the diagonal are filled, for all pairs together."""
    far, pairs = radius + 1, a.shape[1]
    width = 2 * radius + 1  # cell w of row i is column i + w - radius
    row = np.full((width, pairs), far, dtype=np.int8)
    for w in range(radius, width):
        row[w] = w - radius
    out = np.full(pairs, far, dtype=np.int8)

    def ended(i: int) -> None:
        at = np.flatnonzero(m == i)
        w = n[at] - i + radius
        inside = (w >= 0) & (w < width)
        out[at[inside]] = row[w[inside], at[inside]]

    ended(0)
    for i in range(1, int(m.max(initial=0)) + 1):
        new = np.full((width, pairs), far, dtype=np.int8)
        for w in range(width):
            j = i + w - radius
            if j < 0 or j > len(b):
                continue
            if j == 0:
                new[w] = min(i, far)
                continue
            best = row[w] + (a[i - 1] != b[j - 1])
            if w + 1 < width:
                np.minimum(best, row[w + 1] + 1, out=best)
            if w:
                np.minimum(best, new[w - 1] + 1, out=best)
            np.minimum(best, far, out=new[w])
        row = new
        ended(i)
    return out.astype(np.int64)
