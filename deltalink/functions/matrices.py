"""Similarities of all values of one list with all of another, as numpy matrices; equal to those of :mod:`similarity` bit by bit.

A value is a column of bits, one for each of its places, by letter; values of equal length are taken together as rows.
Values of over 64 characters are measured pair by pair.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np

from ..schema import UNIT
from .similarity import jaro_winkler_of, jaro_winkler_value

_WIDEST = 64  # characters that a column of bits holds
_CELLS = 1 << 15  # of a matrix at once


class _Bits:
    """The letters of ``a`` as numbers, and those of ``b`` as bits of their places."""

    def __init__(self, a: Sequence[str], b: Sequence[str]):
        self.len_a, self.len_b = [np.array([len(x) for x in side], np.int64) for side in (a, b)]
        width = max(1, self.len_a.max(initial=0), self.len_b.max(initial=0))
        spelt = np.array([*a, *b], f"U{width}").view(np.uint32).reshape(-1, width)
        letters, codes = np.unique(spelt, return_inverse=True)
        codes = codes.reshape(spelt.shape)
        self.a, own = codes[: len(a)], codes[len(a) :]
        widest = self.len_b.max(initial=0)
        self.kind = next(k for bits, k in ((16, np.uint16), (32, np.uint32), (64, np.uint64)) if widest <= bits)
        self.places = np.zeros((len(letters), len(b)), self.kind)
        for p in range(widest):
            held = np.flatnonzero(self.len_b > p)
            self.places[own[held, p], held] |= self.kind(1 << p)
        self.full = self.masks(lambda n: (1 << n) - 1)

    def masks(self, of) -> np.ndarray:
        """A mask for each value of ``b`` by its length."""
        table = np.array([of(n) & (1 << _WIDEST) - 1 for n in range(self.len_b.max(initial=0) + 1)], np.uint64)
        return table[self.len_b].astype(self.kind)

    def rows(self) -> Iterator[tuple[int, np.ndarray]]:
        """(length, numbers of values of ``a`` of that length), some at a time."""
        step = max(1, _CELLS // max(1, len(self.len_b)))
        for n in np.unique(self.len_a):
            same = np.flatnonzero(self.len_a == n)
            for k in range(0, len(same), step):
                yield int(n), same[k : k + step]


def _short(values: Sequence[str]) -> tuple[np.ndarray, np.ndarray]:
    wide = np.array([len(x) > _WIDEST for x in values], bool)
    return np.flatnonzero(~wide), np.flatnonzero(wide)


def _with_long(a: Sequence[str], b: Sequence[str], measure, one, kind) -> np.ndarray:
    """``measure`` for short values, ``one`` for pairs with a long one."""
    (sa, la), (sb, lb) = _short(a), _short(b)
    if not len(la) and not len(lb):
        return measure(a, b)
    out = np.empty((len(a), len(b)), kind)
    out[np.ix_(sa, sb)] = measure([a[i] for i in sa], [b[j] for j in sb])
    for i in la:
        out[i] = [one(a[i], y) for y in b]
    for j in lb:
        out[sa, j] = [one(a[i], b[j]) for i in sa]
    return out


def _jaro_winkler_short(a: Sequence[str], b: Sequence[str], boost_at: float) -> np.ndarray:
    out = np.zeros((len(a), len(b)))
    if not len(a) or not len(b):
        return out
    bits = _Bits(a, b)
    heads = [np.array([x[:4] for x in side], "U4").view(np.uint32).reshape(-1, 4) for side in (a, b)]
    last = None
    for n, rows in bits.rows():
        if n == 0:
            continue
        if n != last:
            last = n
            reach = lambda m: max(n, m) // 2 - 1
            windows = [bits.masks(lambda m: (1 << max(0, i + reach(m) + 1)) - 1 & ~((1 << max(0, i - reach(m))) - 1)) & bits.full for i in range(n)]
            # Every value that lengths, matches, swaps and common prefix can give, reckoned when it first comes up.
            per_m, per_b = 5 * (n // 2 + 1), 5 * (n // 2 + 1) * (n + 1)
            table = np.full(per_b * (int(bits.len_b.max()) + 1), np.nan)
            start = (bits.len_b * per_b).astype(np.int32)
        free = np.repeat(bits.full[None, :], len(rows), 0)
        found, there = [], []
        for i in range(n):
            p = bits.places[bits.a[rows, i]]
            hit = p & windows[i]
            hit &= free
            hit &= np.negative(hit)
            free ^= hit
            found.append(hit)
            there.append(p)
        taken = free ^ bits.full
        m = np.bitwise_count(taken).astype(np.int32)
        good = np.zeros(taken.shape, np.uint8)
        for hit, p in zip(found, there):
            low = taken & np.negative(taken)
            low *= np.minimum(hit, bits.kind(1))
            taken ^= low
            low &= p
            good += low != 0
        same = np.zeros(taken.shape, np.int32)
        going = np.ones(taken.shape, bool)
        for k in range(min(4, n)):
            going &= (heads[0][rows, k][:, None] == heads[1][None, :, k]) & (bits.len_b > k)
            same += going
        code = start + m * per_m + ((m - good) // 2) * 5 + same
        value = table[code]
        if np.isnan(value).any():
            for c in np.unique(code[np.isnan(value)]):
                of_b, rest = divmod(int(c), per_b)
                matched, rest = divmod(rest, per_m)
                table[c] = jaro_winkler_of(n, of_b, matched, *divmod(rest, 5), boost_at)
            value = table[code]
        out[rows] = value
    return out


def jaro_winkler(a: Sequence[str], b: Sequence[str], boost_at: float = 0.7) -> np.ndarray:
    """:func:`similarity.jaro_winkler_value` of the distinct values of ``a`` (rows) and of ``b`` (columns)."""
    one = lambda x, y: jaro_winkler_value(x, y, boost_at=boost_at)
    out = _with_long(a, b, lambda x, y: _jaro_winkler_short(x, y, boost_at), one, float)
    at = {y: j for j, y in enumerate(b) if y}
    for i, x in enumerate(a):
        if x in at:
            out[i, at[x]] = 1.0  # single letters have no window
    return out


def _levenshtein_one(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        before, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            before, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, before + (x != y))
    return row[-1]


def _levenshtein_short(a: Sequence[str], b: Sequence[str]) -> np.ndarray:
    out = np.zeros((len(a), len(b)), np.int32)
    if not len(a) or not len(b):
        return out
    bits = _Bits(a, b)
    last, one = bits.masks(lambda m: 1 << m >> 1), bits.kind(1)
    for n, rows in bits.rows():
        # A column of the table of distances at a time, as bits of its steps up and down.
        up = np.full((len(rows), len(b)), ~bits.kind(0))
        down = np.zeros_like(up)
        score = np.repeat(bits.len_b.astype(np.int16)[None, :], len(rows), 0)
        for i in range(n):
            p = bits.places[bits.a[rows, i]]
            vertical = p | down
            across = p & up
            across += up
            across ^= up
            across |= p
            rise, fall = down | ~(across | up), up & across
            score += (rise & last) != 0
            score -= (fall & last) != 0
            rise <<= one
            rise |= one
            fall <<= one
            up = fall | ~(vertical | rise)
            down = rise & vertical
        out[rows] = np.where(bits.len_b == 0, n, score)
    return out


def levenshtein(a: Sequence[str], b: Sequence[str]) -> np.ndarray:
    """Edit distances of the values of ``a`` (rows) and of ``b`` (columns)."""
    return _with_long(a, b, _levenshtein_short, _levenshtein_one, np.int32)


def normalised_levenshtein(a: Sequence[str], b: Sequence[str]) -> np.ndarray:
    longest = np.maximum(np.array([len(x) for x in a], np.int64)[:, None], np.array([len(x) for x in b], np.int64)[None, :])
    return np.where(longest == 0, 1.0, 1.0 - levenshtein(a, b) / np.maximum(longest, 1))


def millionths(ratio: np.ndarray) -> np.ndarray:
    return np.floor(ratio * float(UNIT)).astype(np.int64)


def monge_elkan(a: Sequence[Sequence[str]], b: Sequence[Sequence[str]]) -> tuple[np.ndarray, np.ndarray]:
    """Mean and maximum, in millionths, of both directions of the Monge-Elkan similarity of token lists; 0 where a side has none.

    A pair of distinct tokens is measured once, however many lists hold it.
    """
    mean, most = np.zeros((len(a), len(b)), np.int64), np.zeros((len(a), len(b)), np.int64)
    numbers = [{t: k for k, t in enumerate(dict.fromkeys(t for x in side for t in x))} for side in (a, b)]
    alike = normalised_levenshtein(*[list(n) for n in numbers])

    def by_count(side, number):
        """(places in the list, (records, tokens) numbers) by number of tokens."""
        counts = np.array([len(x) for x in side], np.int64)
        for n in np.unique(counts[counts > 0]):
            at = np.flatnonzero(counts == n)
            yield at, np.array([[number[t] for t in side[i]] for i in at])

    for at_a, of_a in by_count(a, numbers[0]):
        for at_b, of_b in by_count(b, numbers[1]):
            step = max(1, _CELLS // len(at_b))
            for k in range(0, len(at_a), step):
                rows = [alike[x] for x in of_a[k : k + step].T]
                cells = [[np.take(row, y, axis=1) for y in of_b.T] for row in rows]
                total = lambda best: sum(best[1:], best[0])
                forth = total([np.maximum.reduce(of_x) for of_x in cells]) / of_a.shape[1]
                back = total([np.maximum.reduce(of_y) for of_y in zip(*cells)]) / of_b.shape[1]
                places = np.ix_(at_a[k : k + step], at_b)
                mean[places] = millionths((forth + back) / 2)
                most[places] = millionths(np.maximum(forth, back))
    return mean, most
