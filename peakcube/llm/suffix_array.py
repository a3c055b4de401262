"""Suffix arrays by induced sorting, and permuted common prefixes.

Suffixes are classified as larger (L) or smaller (S) than the next; an S after an L is leftmost-
smaller (LMS). LMS suffixes are put at the ends of their symbols' buckets; a scan from left to
right induces the L suffixes at the heads of their buckets, one from right to left the S suffixes
at the tails. Done with LMS suffixes in any order this sorts the LMS substrings, which get names;
unless all names differ, the string of names is sorted by the same method, and a second induction
from the LMS suffixes in their order gives the array. Every suffix is moved a constant number of
times a level, and a level is at most half as long as the one before.

Both scans go bucket by bucket where symbols are few (all that one bucket induces moves at once),
and suffix by suffix where they are many, as in the strings of names.

Common prefixes are computed in text order: where the symbol before a suffix equals the one before
its predecessor in the array, the prefix is one less than that of the suffix before; only the other
suffixes are compared, symbol by symbol in packed words.
"""

from __future__ import annotations

import numpy as np

#: Suffixes a symbol from which scans go by buckets.
DENSE = 256


def classify(s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(which suffixes are smaller than the next, LMS positions); the end is less than any symbol."""
    n = len(s)
    differs = np.append(s[1:] != s[:-1], True)
    change = np.minimum.accumulate(np.where(differs, np.arange(n), n)[::-1])[::-1]
    ahead = np.append(s, -1)
    smaller = ahead[change] < ahead[change + 1]
    return smaller, np.flatnonzero(smaller[1:] & ~smaller[:-1]) + 1


def _by_buckets(s: np.ndarray, kinds: int, smaller: np.ndarray, lms: np.ndarray) -> np.ndarray:
    size = np.bincount(s, minlength=kinds)
    end = np.cumsum(size)
    start = end - size
    sa = np.full(len(s), -1, np.int64)
    small = s.astype(np.uint8 if kinds <= 1 << 8 else np.uint16 if kinds <= 1 << 16 else np.int64)

    def dealt(which: np.ndarray) -> tuple[np.ndarray, ...]:
        """which by symbol, each one's symbol and place among its kind, and how many there are of which symbol."""
        order = np.argsort(small[which], kind="stable")
        which = which[order]
        symbols = s[which]
        new = np.ones(len(which) + 1, bool)
        np.not_equal(symbols[1:], symbols[:-1], out=new[1:-1])
        edges = new.nonzero()[0]
        first, counts = edges[:-1], edges[1:] - edges[:-1]
        return which, symbols, np.arange(len(which)) - np.repeat(first, counts), symbols[first], counts

    seeds = np.bincount(s[lms], minlength=kinds)
    placed, symbols, within, *_ = dealt(lms)
    sa[(end - seeds)[symbols] + within] = placed

    head, tail = start.copy(), end.copy()

    def to_heads(block: np.ndarray) -> None:
        before = block[block > 0] - 1
        before = before[~smaller[before]]
        if len(before):
            before, symbols, within, kind, counts = dealt(before)
            sa[head[symbols] + within] = before
            head[kind] += counts

    def to_tails(block: np.ndarray) -> None:
        before = block[block > 0] - 1
        before = before[smaller[before]]
        if len(before):
            before, symbols, within, kind, counts = dealt(before)
            sa[tail[symbols] - 1 - within] = before
            tail[kind] -= counts

    sa[head[s[-1]]] = len(s) - 1  # induced by the end
    head[s[-1]] += 1
    for c in np.flatnonzero(size).tolist():
        done = start[c]
        while done < head[c]:
            block, done = sa[done : head[c]], head[c]
            to_heads(block)
        if seeds[c]:
            to_heads(sa[end[c] - seeds[c] : end[c]])
    for c in np.flatnonzero(size)[::-1].tolist():
        done = end[c]
        while tail[c] < done:
            block, done = sa[tail[c] : done][::-1], tail[c]
            to_tails(block)
        if head[c] > start[c]:
            to_tails(sa[start[c] : head[c]][::-1])
    return sa


def _by_suffixes(s: np.ndarray, kinds: int, smaller: np.ndarray, lms: np.ndarray) -> np.ndarray:
    ends = np.cumsum(np.bincount(s, minlength=kinds))
    symbols, less, n = s.tolist(), smaller.tolist(), len(s)
    sa, tail = [-1] * n, ends.tolist()
    for j in lms[::-1].tolist():
        c = symbols[j]
        tail[c] -= 1
        sa[tail[c]] = j
    head = [0, *ends[:-1].tolist()]
    c = symbols[n - 1]
    sa[head[c]] = n - 1
    head[c] += 1
    for j in sa:  # filled ahead of the scan
        if j > 0 and not less[j - 1]:
            c = symbols[j - 1]
            sa[head[c]] = j - 1
            head[c] += 1
    tail = ends.tolist()
    for i in range(n - 1, -1, -1):
        j = sa[i]
        if j > 0 and less[j - 1]:
            c = symbols[j - 1]
            tail[c] -= 1
            sa[tail[c]] = j - 1
    return np.array(sa, np.int64)


class Packed:
    """Several symbols of a string in one number, to compare many at once; beyond the end are zeros."""

    def __init__(self, s: np.ndarray):
        bits = (int(s.max()) + 1).bit_length()
        self.each = max(1, 63 // bits)
        padded = np.concatenate([s.astype(np.int64) + 1, np.zeros(2 * self.each, np.int64)])
        self.at = np.zeros(len(s) + self.each, np.int64)
        for k in range(self.each):
            self.at = self.at << bits | padded[k : k + len(self.at)]
        self.bits = bits

    def same(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """How many symbols from a and from b on are equal; pairs a, b are different places."""
        out, left, step = np.zeros(len(a), np.int64), np.arange(len(a)), 0
        while len(left):
            x = self.at[a[left] + step] ^ self.at[b[left] + step]
            differ = np.flatnonzero(x)
            if len(differ):
                high = np.frexp(x[differ].astype(np.float64))[1] - 1  # the highest bit that differs, or one too high by rounding
                high -= (x[differ] >> high.astype(np.int64)) == 0
                out[left[differ]] = step + self.each - 1 - high // self.bits
                left = left[x == 0]
            step += self.each
        return out


def _names(s: np.ndarray, lms: np.ndarray, order: np.ndarray) -> tuple[np.ndarray, int]:
    """Names of the LMS substrings in text order, from their sorted order, and how many there are."""
    length = np.diff(np.append(lms, len(s))) + 1
    number = np.full(len(s), -1, np.int64)
    number[lms] = np.arange(len(lms))
    which = number[order]
    a, b = which[:-1], which[1:]
    new = np.ones(len(which), bool)
    # The last substring holds the end, so it equals no other.
    alike = np.flatnonzero((length[a] == length[b]) & (a != len(lms) - 1) & (b != len(lms) - 1))
    if len(alike):
        packed, step = Packed(s), 0
        size = length[a[alike]]
        while len(alike):
            x = packed.at[lms[a[alike]] + step] ^ packed.at[lms[b[alike]] + step]
            short = np.clip(packed.each - (size - step), 0, packed.each)
            fits = (x >> (short * packed.bits)) == 0
            new[alike[fits & (size <= step + packed.each)] + 1] = False
            go = fits & (size > step + packed.each)
            alike, size, step = alike[go], size[go], step + packed.each
    named = np.cumsum(new) - 1
    out = np.empty(len(lms), np.int64)
    out[which] = named
    return out, int(named[-1]) + 1


def suffix_array(s: np.ndarray) -> np.ndarray:
    """Start positions of all suffixes of s, whole numbers of at least 0, in their order."""
    n = len(s)
    if n < 2:
        return np.arange(n)
    s = s.astype(np.int64, copy=False)
    kinds = int(s.max()) + 1
    smaller, lms = classify(s)
    induce = _by_buckets if n >= DENSE * kinds else _by_suffixes
    if len(lms) > 1:
        among = np.zeros(n, bool)
        among[lms] = True
        rough = induce(s, kinds, smaller, lms)
        order = rough[among[rough]]
        named, count = _names(s, lms, order)
        if count < len(lms):
            order = lms[suffix_array(named)]
        lms = order
    return induce(s, kinds, smaller, lms)


def predecessors(sa: np.ndarray) -> np.ndarray:
    """The suffix before each suffix in the array, by text position (-1: none)."""
    before = np.full(len(sa), -1, np.int64)
    before[sa[1:]] = sa[:-1]
    return before


def permuted_prefixes(s: np.ndarray, sa: np.ndarray) -> np.ndarray:
    """Common prefix of each suffix, in text order, with the suffix before it in the array."""
    n = len(s)
    if n < 2:
        return np.zeros(n, np.int64)
    before = predecessors(sa)
    follows = np.zeros(n, bool)
    i = np.flatnonzero(before[1:] > 0) + 1
    follows[i] = s[i - 1] == s[before[i] - 1]
    out = np.zeros(n, np.int64)
    alone = np.flatnonzero(~follows & (before >= 0))
    out[alone] = Packed(s).same(alone, before[alone])
    last = np.maximum.accumulate(np.where(follows, 0, np.arange(n)))
    return out[last] - (np.arange(n) - last)


def repeated(s: np.ndarray, window: int) -> np.ndarray:
    """Positions whose next window symbols also stand at another position."""
    sa = suffix_array(s)
    i = np.flatnonzero(permuted_prefixes(s, sa) >= window)
    return np.unique(np.concatenate([i, predecessors(sa)[i]]))
