"""Suffix arrays by induced sorting, and common prefixes in text order."""

from __future__ import annotations

import numpy as np


def types(s: np.ndarray) -> np.ndarray:
    """True where a suffix is smaller than the next one; the last symbol must be the least and occur once."""
    n = len(s)
    t = np.ones(n, bool)
    if n > 1:
        differs = np.where(s[:-1] != s[1:], np.arange(n - 1), n)
        at = np.minimum.accumulate(differs[::-1])[::-1]
        t[:-1] = s[at] < s[at + 1]
    return t


def _ranks(ch: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Stable order by symbol, each row's rank among its symbol, the symbols and their counts."""
    o = np.argsort(ch, kind="stable")
    c = ch[o]
    first = np.flatnonzero(np.concatenate([[True], c[1:] != c[:-1]]))
    counts = np.diff(np.append(first, len(c)))
    return o, np.arange(len(c)) - np.repeat(first, counts), c[first], counts


def _induce_by_bucket(s: np.ndarray, t: np.ndarray, heads: np.ndarray, ends: np.ndarray, lms: np.ndarray) -> np.ndarray:
    """Whole buckets at a time: what a bucket induces goes to its own end or to other buckets in one scatter."""
    n = len(s)
    sa = np.full(n, -1, np.int64)
    own = np.bincount(s[lms], minlength=len(heads))
    o, rank, _, _ = _ranks(s[lms])
    ch = s[lms][o]
    sa[ends[ch] - own[ch] + rank] = lms[o]
    up = heads.copy()
    present = np.flatnonzero(ends > heads)

    def put_up(j: np.ndarray) -> None:
        if len(j):
            ch = s[j]
            o, rank, sym, counts = _ranks(ch)
            sa[up[ch[o]] + rank] = j[o]
            up[sym] += counts

    for c in present:
        now = sa[heads[c] : up[c]]
        while len(now):
            j = now - 1
            j = j[j >= 0]
            j = j[~t[j]]
            same = s[j] == c
            put_up(j[~same])
            now = j[same]
            sa[up[c] : up[c] + len(now)] = now
            up[c] += len(now)
        j = sa[ends[c] - own[c] : ends[c]] - 1
        j = j[j >= 0]
        put_up(j[~t[j]])
    down = ends.copy()

    def put_down(j: np.ndarray) -> None:
        if len(j):
            ch = s[j]
            o, rank, sym, counts = _ranks(ch)
            sa[down[ch[o]] - 1 - rank] = j[o]
            down[sym] -= counts

    for c in present[::-1]:
        now = sa[down[c] : ends[c]][::-1]
        while len(now):
            j = now - 1
            j = j[j >= 0]
            j = j[t[j]]
            same = s[j] == c
            put_down(j[~same])
            now = j[same]
            sa[down[c] - len(now) : down[c]] = now[::-1]
            down[c] -= len(now)
        j = sa[heads[c] : up[c]][::-1] - 1
        j = j[j >= 0]
        put_down(j[t[j]])
    sa[0] = n - 1
    return sa


def _induce_one_by_one(s: np.ndarray, t: np.ndarray, heads: np.ndarray, ends: np.ndarray, lms: np.ndarray) -> np.ndarray:
    """Suffix by suffix, for alphabets whose buckets hold a few suffixes each."""
    n = len(s)
    sym, small = s.tolist(), t.tolist()
    sa, at = [-1] * n, ends.tolist()
    for i in reversed(lms.tolist()):
        at[sym[i]] -= 1
        sa[at[sym[i]]] = i
    at = heads.tolist()
    for i in range(n):
        j = sa[i] - 1
        if j >= 0 and not small[j]:
            c = sym[j]
            sa[at[c]] = j
            at[c] += 1
    at = ends.tolist()
    for i in range(n - 1, -1, -1):
        j = sa[i] - 1
        if j >= 0 and small[j]:
            c = sym[j]
            at[c] -= 1
            sa[at[c]] = j
    return np.array(sa, np.int64)


def _same_as_previous(s: np.ndarray, order: np.ndarray, lms: np.ndarray) -> np.ndarray:
    """For leftmost-smaller substrings in sorted order: whether each equals the one before it."""
    length = np.append(np.diff(lms) + 1, 1)
    size = length[np.searchsorted(lms, order)]
    a, b = order[:-1], order[1:]
    same = size[:-1] == size[1:]
    live, k = np.flatnonzero(same), 0
    while len(live):
        differ = s[a[live] + k] != s[b[live] + k]
        same[live[differ]] = False
        k += 1
        live = live[~differ]
        live = live[size[live] > k]
    return np.append(False, same)


def suffix_array(s: np.ndarray, symbols: int | None = None) -> np.ndarray:
    """Starts of the suffixes of ``s`` in sorted order; its last symbol must be the least and occur once.

    Suffixes are classified, the leftmost-smaller substrings are sorted by
    induction and named, the string of names is sorted by this function where
    names repeat, and the order of the leftmost-smaller suffixes induces all.
    """
    s = np.asarray(s, np.int64)
    n = len(s)
    if n < 2:
        return np.arange(n)
    symbols = symbols or int(s.max()) + 1
    t = types(s)
    is_lms = np.append(False, t[1:] & ~t[:-1])
    lms = np.flatnonzero(is_lms)
    ends = np.cumsum(np.bincount(s, minlength=symbols))
    heads = np.append(0, ends[:-1])
    induce = _induce_by_bucket if n > 400 * symbols else _induce_one_by_one
    sa = induce(s, t, heads, ends, lms)
    order = sa[is_lms[sa]]
    names = np.cumsum(~_same_as_previous(s, order, lms)) - 1
    if names[-1] + 1 < len(order):
        reduced = np.empty(len(order), np.int64)
        reduced[np.searchsorted(lms, order)] = names
        order = lms[suffix_array(reduced, int(names[-1]) + 1)]
    return induce(s, t, heads, ends, order)


def permuted_common_prefixes(data: np.ndarray, sa: np.ndarray, most: int) -> np.ndarray:
    """For each start in text order, how many bytes its suffix shares with the one before it in ``sa``, at most ``most``.

    Eight bytes are compared at a time, for the starts that still agree.
    """
    n = len(data)
    before = np.full(n, -1, np.int64)
    before[sa[1:]] = sa[:-1]
    padded = np.concatenate([data, np.zeros(most + 16, data.dtype)])
    words = np.ndarray((n + most + 8,), "<u8", padded.tobytes(), 0, (1,))
    out = np.zeros(n, np.int64)
    live, k = np.flatnonzero(before >= 0), 0
    while len(live) and k < most:
        x = words[live + k] ^ words[before[live] + k]
        low = x & (~x + np.uint64(1))  # the lowest bit that differs
        shared = np.where(x == 0, 8, np.bitwise_count(low - np.uint64(1)) // 8)
        out[live] += shared
        live = live[shared == 8]
        k += 8
    # bytes beyond the text are no bytes of it
    return np.minimum(np.minimum(out, most), np.where(before >= 0, n - np.maximum(np.arange(n), before), 0))
