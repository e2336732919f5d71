"""Edit distances of one string to many, with a bit for each row of the table.

The table of a pattern (rows) and a text (columns) changes by -1, 0 or 1 from cell to cell. Two bit vectors hold where a column goes up and
down from row to row, and a handful of word operations lead to the next column (bit-parallel dynamic programming). A pattern of more than 64 code points takes
several words: word w works on a column one step after word w - 1 did, so that all words of all texts go through one operation together.

Where most of a block of long strings is asked for, the same table is cut the other way: a word holds one cell of 64 texts, and the cells of
an antidiagonal go through one operation together. A step between cells is held as two bits (not down; not up), so that a cell takes
eight operations, no sum and no shift, and the texts' symbols are read as whole rows of bits instead of one by one."""

from __future__ import annotations

import numpy as np

_ONE, _TOP = np.uint64(1), np.uint64(63)


def codes_of(strings: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(code points of all strings one after another, their lengths)."""
    raw = np.frombuffer("".join(strings).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    return raw, np.fromiter(map(len, strings), dtype=np.int64, count=len(strings))


def _symbols(alphabet: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """Places in the sorted alphabet, from 1; 0 for code points that it lacks."""
    if not len(alphabet):
        return np.zeros(len(codes), dtype=np.int32)
    at = np.minimum(np.searchsorted(alphabet, codes), len(alphabet) - 1)
    return np.where(alphabet[at] == codes, at + 1, 0).astype(np.int32)


class Texts:
    """Strings of about one length, column by column, as symbols of a pattern's alphabet."""

    def __init__(self, strings: list[str], alphabet: np.ndarray):
        flat, self.lengths = codes_of(strings)
        self.alphabet = alphabet
        self.columns = np.zeros((int(self.lengths.max(initial=0)), len(strings)), dtype=np.int32)
        text = np.repeat(np.arange(len(strings)), self.lengths)
        place = np.arange(len(flat)) - np.repeat(np.cumsum(self.lengths) - self.lengths, self.lengths)
        self.columns[place, text] = _symbols(alphabet, flat)
        self._planes: dict[tuple[int, int], np.ndarray] = {}
        self._held = 0

    def differ(self, symbols: np.ndarray, k: int) -> np.ndarray:
        """Symbol x column x word: a bit for each text of slice k, set where it has another symbol there."""
        cols = self.columns[:, k : k + self.slice]
        found = []
        for s in symbols.tolist():
            if (s, k) not in self._planes:
                bits = np.zeros((len(cols), -(-cols.shape[1] // 64) * 8), dtype=np.uint8)
                bits[:, : -(-cols.shape[1] // 8)] = np.packbits(cols != s, axis=1, bitorder="little")
                if self._held + bits.nbytes > PLANES:
                    self._planes, self._held = {}, 0
                self._planes[s, k] = bits.view(np.uint64)
                self._held += bits.nbytes
            found.append(self._planes[s, k])
        return np.stack(found)

    @property
    def slice(self) -> int:
        return SLICE if len(self.columns) > 400 else 2 * SLICE

    def peq(self, pattern: str) -> np.ndarray:
        """Word x symbol: the rows of the pattern that hold the symbol, as bits; symbol 0 is in none."""
        codes, _ = codes_of([pattern])
        table = np.zeros((max(1, -(-len(codes) // 64)), len(self.alphabet) + 1), dtype=np.uint64)
        row = np.arange(len(codes))
        np.bitwise_or.at(table, (row // 64, _symbols(self.alphabet, codes)), _ONE << (row % 64).astype(np.uint64))
        table[:, 0] = 0
        return table


#: Words that one operation works on: few enough that a dozen arrays of them stay in a core's cache.
WORDS = 1 << 13
#: Texts of a slice, the least of one, and the least length of the strings that slices are for; bytes of the bits that a block keeps.
SLICE, LEAST, LONG, PLANES = 2048, 512, 96, 1 << 25


def distances(pattern: str, texts: Texts, at: np.ndarray | None = None) -> np.ndarray:
    """Edit distances (insertions, deletions and replacements of code points) of the pattern to the texts (`at`: to those only). The texts'
    alphabet holds the pattern's code points."""
    lengths = texts.lengths if at is None else texts.lengths[at]
    if not pattern or not len(lengths):
        return lengths.astype(np.int64)
    if len(pattern) < LONG or len(texts.columns) < LONG:
        return _by_words(pattern, texts, at)
    place = np.arange(len(lengths)) if at is None else at
    codes, of = np.unique(_symbols(texts.alphabet, codes_of([pattern])[0]), return_inverse=True)
    out, left = np.zeros(len(place), dtype=np.int64), np.ones(len(place), dtype=bool)
    for k in range(0, len(texts.lengths), texts.slice):
        own = texts.lengths[k : k + texts.slice]
        here = np.flatnonzero(place // texts.slice == k // texts.slice)
        if len(own) >= LEAST and 2 * len(here) >= len(own) and len(codes) * len(texts.columns) * len(own) // 8 <= PLANES:
            out[here] = _diagonals(texts.differ(codes, k), of, own)[place[here] - k]
            left[here] = False
    if left.any():
        out[left] = _by_words(pattern, texts, place[left])
    return out


def _diagonals(differ: np.ndarray, of: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The last row of the tables of a pattern (its symbols' places in differ) at the texts' lengths."""
    symbols, width, words = differ.shape
    m, flat = len(of), differ.reshape(symbols * width, words)
    ones = ~np.uint64(0)
    # Steps down a column (by row) and along a row (row i hands its own to row i + 1): not -1, and not +1. The borders' steps are +1.
    down, down_flat = np.full((m, words), ones), np.zeros((m, words), dtype=np.uint64)
    along, along_flat, next_along, next_flat = (np.full((m + 1, words), x, dtype=np.uint64) for x in (ones, 0, ones, 0))
    last, last_flat = (np.empty((width, words), dtype=np.uint64) for _ in range(2))
    rise, both = (np.empty((m, words), dtype=np.uint64) for _ in range(2))
    start = of * width - np.arange(m)
    for step in range(width + m - 1):
        lo, hi = max(0, step - width + 1), min(m, step + 1)  # the rows that have a column now
        d, x, v, vf, h, hf = (a[lo:hi] for a in (rise, both, down, down_flat, along, along_flat))
        np.take(flat, start[lo:hi] + step, axis=0, out=d, mode="clip")
        d &= v
        d &= h  # the diagonal step is +1, else 0
        np.bitwise_or(d, vf, out=next_along[lo + 1 : hi + 1])
        np.bitwise_and(d, vf, out=x)
        np.bitwise_xor(x, v, out=next_flat[lo + 1 : hi + 1])
        np.bitwise_or(d, hf, out=v)
        d &= hf
        np.bitwise_xor(d, h, out=vf)
        if hi == m:
            last[step - m + 1], last_flat[step - m + 1] = next_along[m], next_flat[m]
        along, next_along, along_flat, next_flat = next_along, along, next_flat, along_flat
    # +1 where not "not +1", -1 where not "not -1", up to each text's length.
    up, fall = (np.unpackbits((~a).view(np.uint8), axis=1, bitorder="little", count=len(lengths)) for a in (last_flat, last))
    live = np.arange(width)[:, None] < lengths
    return m + (up & live).sum(0, dtype=np.int64) - (fall & live).sum(0, dtype=np.int64)


def _by_words(pattern: str, texts: Texts, at: np.ndarray | None) -> np.ndarray:
    lengths = texts.lengths if at is None else texts.lengths[at]
    table = texts.peq(pattern)
    size = max(64, WORDS // len(table))
    found = []
    for k in range(0, len(lengths), size):
        own = lengths[k : k + size]
        some = slice(k, k + size) if at is None else at[k : k + size]
        found.append(_columns(len(pattern), table, texts.columns[: int(own.max()), some], own))
    return np.concatenate(found)


def _columns(m: int, table: np.ndarray, cols: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The last row of the tables of a pattern of m code points, at the texts' lengths."""
    words, symbols = table.shape
    width, n = cols.shape
    offset, flat = (np.arange(words, dtype=np.int32) * symbols)[:, None], table.ravel()
    up, down = np.full((words, n), ~np.uint64(0)), np.zeros((words, n), dtype=np.uint64)
    # What a word hands down at its highest row: +1 and -1 of the next word's lowest, one step later. The first word gets +1 each column.
    # Read and written in turns; the row after the last word's is never read.
    plus, minus, plus_next, minus_next = (np.zeros((words + 1, n), dtype=np.uint64) for _ in range(4))
    plus[0] = plus_next[0] = 1
    place = np.empty((words, n), dtype=np.int32)
    eqs, xvs, ts, phs, mhs = (np.empty((words, n), dtype=np.uint64) for _ in range(5))
    last = np.uint64((m - 1) % 64)
    score = np.full(n, m, dtype=np.int64)
    for step in range(width + words - 1):
        lo, hi = max(0, step - width + 1), min(words, step + 1)  # the words that have a column now
        eq, xv, t, ph, mh, v, d, p, q = (x[lo:hi] for x in (eqs, xvs, ts, phs, mhs, up, down, plus, minus))
        np.add(cols[step - hi + 1 : step - lo + 1][::-1], offset[lo:hi], out=place[lo:hi])
        np.take(flat, place[lo:hi], out=eq, mode="clip")
        np.bitwise_or(eq, d, out=xv)
        eq |= q
        np.bitwise_and(eq, v, out=t)
        t += v
        t ^= v
        t |= eq
        np.bitwise_or(t, v, out=ph)
        np.invert(ph, out=ph)
        ph |= d
        np.bitwise_and(v, t, out=mh)
        if hi == words:
            left = step - words + 1 < lengths
            score += left & ((ph[-1] >> last) & _ONE).astype(bool)
            score -= left & ((mh[-1] >> last) & _ONE).astype(bool)
        np.right_shift(ph, _TOP, out=plus_next[lo + 1 : hi + 1])
        np.right_shift(mh, _TOP, out=minus_next[lo + 1 : hi + 1])
        ph <<= _ONE
        ph |= p
        mh <<= _ONE
        mh |= q
        np.bitwise_or(xv, ph, out=v)
        np.invert(v, out=v)
        v |= mh
        np.bitwise_and(ph, xv, out=d)
        plus, minus, plus_next, minus_next = plus_next, minus_next, plus, minus
    return score
