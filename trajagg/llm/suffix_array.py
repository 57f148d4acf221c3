"""Suffix arrays by induced sorting, and permuted common prefixes.

Suffixes are classed as larger (L) or smaller (S) than their right neighbour; the substrings between leftmost-smaller (LMS) positions are sorted by one
induction and named, the string of names is sorted by recursion if names repeat, and a second induction gives the whole array in linear time.

Over bytes an induction runs bucket by bucket on whole slices: all entries of a bucket that are known are followed at once, and those that
land in the bucket itself form the next slice, which keeps the scan's order exactly.  The strings of names, whose alphabet is as large as
they are, take the same scan entry by entry.
"""

from __future__ import annotations

import numpy as np


def types(t: np.ndarray) -> np.ndarray:
    """True for S.  ``t`` ends with its only smallest value."""
    n = len(t)
    s = np.ones(n, bool)
    if n < 2:
        return s
    step = np.sign(t[1:].astype(np.int64) - t[:-1])
    at = np.where(step != 0, np.arange(n - 1), n)
    nearest = np.minimum.accumulate(at[::-1])[::-1]  # the first unequal neighbour to the right decides a run
    s[:-1] = step[np.minimum(nearest, n - 2)] > 0
    return s


def _put(sa, t, entries, pointer, down: bool):
    """Append ``entries`` (in scan order) to their buckets: at the heads going up, or at the tails going down."""
    ch = t[entries]
    order = np.argsort(ch, kind="stable")
    ch, entries = ch[order], entries[order]
    first = np.flatnonzero(np.concatenate(([True], ch[1:] != ch[:-1])))
    count = np.diff(np.append(first, len(ch)))
    within = np.arange(len(ch)) - np.repeat(first, count)
    if down:
        sa[pointer[ch] - 1 - within] = entries
        pointer[ch[first]] -= count
    else:
        sa[pointer[ch] + within] = entries
        pointer[ch[first]] += count


def _induce_slices(t, s, lms):
    """Suffixes in order, from LMS positions in order; ``t`` over a small alphabet."""
    n = len(t)
    size = np.bincount(t)
    end = np.cumsum(size)
    begin = end - size
    sa = np.full(n, -1, np.int64)
    head = t[lms]
    order = np.argsort(head, kind="stable")
    n_lms = np.bincount(head, minlength=len(size))
    first = np.cumsum(n_lms) - n_lms
    sa[(end - n_lms)[head[order]] + np.arange(len(lms)) - first[head[order]]] = lms[order]
    pointer = begin.copy()
    present = np.flatnonzero(size)

    def follow(e, small: bool):
        e = e[e > 0] - 1
        return e[s[e] == small]

    for c in present:
        low = begin[c]
        while low < pointer[c]:
            high = pointer[c]
            e = follow(sa[low:high], False)
            low = high
            if len(e):
                _put(sa, t, e, pointer, False)
        if n_lms[c]:
            e = follow(sa[end[c] - n_lms[c] : end[c]], False)
            if len(e):
                _put(sa, t, e, pointer, False)
    large_end = pointer
    pointer = end.copy()
    for c in present[::-1]:
        high = end[c]
        while high > pointer[c]:
            low = pointer[c]
            e = follow(sa[low:high][::-1], True)
            high = low
            if len(e):
                _put(sa, t, e, pointer, True)
        if large_end[c] > begin[c]:
            e = follow(sa[begin[c] : large_end[c]][::-1], True)
            if len(e):
                _put(sa, t, e, pointer, True)
    sa[0] = n - 1  # the closing value is its own bucket
    return sa


def _induce_entries(t, s, lms):
    """The same for a large alphabet, entry by entry."""
    n = len(t)
    size = np.bincount(t)
    end = np.cumsum(size)
    begin = (end - size).tolist()
    end = end.tolist()
    tl, sl = t.tolist(), s.tolist()
    sa = [-1] * n
    tail = end[:]
    for j in reversed(lms.tolist()):
        c = tl[j]
        tail[c] -= 1
        sa[tail[c]] = j
    head = begin[:]
    for i in range(n):
        j = sa[i] - 1
        if j >= 0 and not sl[j]:
            c = tl[j]
            sa[head[c]] = j
            head[c] += 1
    tail = end[:]
    for i in range(n - 1, -1, -1):
        j = sa[i] - 1
        if j >= 0 and sl[j]:
            c = tl[j]
            tail[c] -= 1
            sa[tail[c]] = j
    sa[0] = n - 1
    return np.array(sa, np.int64)


def _equal_neighbours(t, order, length):
    """For each LMS substring in order: whether it equals the one before (chars of equal length decide the types too)."""
    a, b, m = order[:-1], order[1:], length[order]
    same = m[:-1] == m[1:]
    pick = np.flatnonzero(same)
    if len(pick):
        k = m[1:][pick]
        base = np.repeat(np.cumsum(k) - k, k)
        off = np.arange(int(k.sum())) - base
        differ = t[np.minimum(np.repeat(a[pick], k) + off, len(t) - 1)] != t[np.minimum(np.repeat(b[pick], k) + off, len(t) - 1)]
        same[pick] = ~np.logical_or.reduceat(differ, np.cumsum(k) - k)
    return same


def induced_sort(t: np.ndarray) -> np.ndarray:
    """The suffix array of ``t``, whose last value is its only smallest one (0)."""
    n = len(t)
    if n < 3:
        return np.argsort(t, kind="stable")
    s = types(t)
    lms = np.flatnonzero(s[1:] & ~s[:-1]) + 1
    induce = _induce_slices if int(t.max()) < 1024 and n > 4096 else _induce_entries
    if len(lms) == 1:
        return induce(t, s, lms)
    sa = induce(t, s, lms)
    is_lms = np.zeros(n, bool)
    is_lms[lms] = True
    order = sa[is_lms[sa]]
    length = np.zeros(n, np.int64)
    length[lms] = np.append(np.diff(lms) + 1, 1)
    name = np.concatenate(([0], np.cumsum(~_equal_neighbours(t, order, length))))
    if name[-1] + 1 < len(lms):
        where = np.zeros(n, np.int64)
        where[order] = name
        order = lms[induced_sort(where[lms])]
    return induce(t, s, order)


SHORT = 16  # characters compared for every position at once


def common_prefixes(t: np.ndarray, sa: np.ndarray, limit: int) -> np.ndarray:
    """Permuted: for each position of ``t``, the common prefix with the suffix before it in ``sa``, counted up to ``limit``.

    The first ``SHORT`` characters are compared position by position.  What is still equal lies in runs: neighbouring positions whose suffixes before them are
    neighbours too.  Such a run is compared once, to its end and ``limit`` characters on, and each position's prefix ends at the first difference ahead."""
    n = len(t)
    before = np.full(n, -1, np.int64)
    before[sa[1:]] = sa[:-1]
    out = np.zeros(n, np.int32)
    live = np.flatnonzero(before >= 0)
    padded = np.concatenate((t, np.full(limit + 1, -1, t.dtype)))
    for step in range(min(SHORT, limit)):
        i, j = live + step, before[live] + step
        live = live[(padded[i] == padded[j]) & (np.maximum(i, j) < n)]
        out[live] += 1
    if not len(live) or limit <= SHORT:
        return out
    first = np.flatnonzero(np.concatenate(([True], (np.diff(live) != 1) | (np.diff(before[live]) != 1))))
    size = np.diff(np.append(first, len(live)))
    for part in np.split(np.arange(len(first)), np.searchsorted(np.cumsum(size + limit), np.arange(PART, int((size + limit).sum()), PART))):
        width = size[part] + limit
        base = np.cumsum(width) - width
        within = np.arange(int(width.sum())) - np.repeat(base, width)
        i = np.repeat(live[first[part]], width) + within
        j = np.repeat(before[live[first[part]]], width) + within
        end = np.repeat(base + width, width)
        differ = (np.maximum(i, j) >= n) | (padded[np.minimum(i, n)] != padded[np.minimum(j, n)])
        ahead = np.minimum.accumulate(np.where(differ, np.arange(len(differ)), len(differ))[::-1])[::-1]
        ahead = np.minimum(ahead, end)
        own = within < np.repeat(size[part], width)
        out[i[own]] = np.minimum(limit, (ahead - np.arange(len(differ)))[own])
    return out


PART = 4_000_000  # characters of runs compared at once
