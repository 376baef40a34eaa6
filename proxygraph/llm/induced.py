"""Suffix arrays by induced sorting, and permuted common prefixes, vectorised with numpy.

``suffix_array`` classifies suffixes (smaller or larger than their right neighbour), sorts the
substrings between leftmost-smaller positions by one inducing pass, names them, solves the reduced string
recursively, and induces the whole order from it.  An inducing pass runs bucket by bucket; inside a bucket
it advances in waves, each wave being a few array operations, so its cost is linear in the text with a
small constant.  Where the alphabet is large against the text, as in most reduced strings, the same pass goes suffix by
suffix.  Either way every level is induced.  ``common_prefixes`` compares text only at irreducible positions; all others follow by
subtraction.
"""

from __future__ import annotations

import numpy as np

#: Suffixes per character of the alphabet from which a pass goes bucket by bucket, in array operations.
WAVE_SHARE = 200


def _classify(s: np.ndarray) -> np.ndarray:
    """True where a suffix is smaller than its right neighbour; the end counts as the least suffix."""
    n = len(s)
    smaller = np.zeros(n + 1, bool)
    smaller[n] = True
    if n > 1:
        step = np.empty(n, np.int8)
        step[-1] = -1
        step[:-1] = (s[1:] > s[:-1]).astype(np.int8) - (s[1:] < s[:-1])
        flat = step == 0
        if flat.any():
            src = np.where(flat, n - 1, np.arange(n))
            src = np.minimum.accumulate(src[::-1])[::-1]
            step = step[src]
        smaller[:n] = step > 0
    return smaller


def _place(sa, head, chars, items, down):
    """Append items (in order) to the buckets of their characters."""
    if not len(items):
        return
    order = np.argsort(chars, kind="stable")
    cs, it = chars[order], items[order]
    edge = np.flatnonzero(np.concatenate(([True], cs[1:] != cs[:-1])))
    count = np.diff(np.append(edge, len(cs)))
    rank = np.arange(len(cs)) - np.repeat(edge, count)
    at = head[cs]
    if down:
        sa[at - rank] = it
        head[cs[edge]] -= count
    else:
        sa[at + rank] = it
        head[cs[edge]] += count


def _induce(s, smaller, lms_sorted, size):
    """Order of all suffixes of s, given an order of the leftmost-smaller ones.  No entry for the end."""
    n = len(s)
    start = np.zeros(len(size) + 1, np.int64)
    np.cumsum(size, out=start[1:])
    sa = np.full(n, -1, np.int32)
    lms_bucket_order = np.argsort(s[lms_sorted], kind="stable")
    lms = lms_sorted[lms_bucket_order]
    lms_from = np.searchsorted(s[lms], np.arange(len(size) + 1), "left")
    head = start[:-1].copy()
    present = np.flatnonzero(size)
    larger = ~smaller[:n]

    def left_larger(entries):
        j = entries[entries > 0] - 1
        return j[larger[j]]

    # the end precedes all: its left neighbour is always a larger-type suffix
    if n and larger[n - 1]:
        sa[head[s[n - 1]]] = n - 1
        head[s[n - 1]] += 1
    for c in present:
        seen = start[c]
        while seen < head[c]:
            upto = head[c]
            j = left_larger(sa[seen:upto])
            _place(sa, head, s[j], j, False)
            seen = upto
        j = left_larger(lms[lms_from[c] : lms_from[c + 1]])
        _place(sa, head, s[j], j, False)
    tail = start[1:] - 1
    for c in present[::-1]:
        seen = start[c + 1] - 1
        while seen > tail[c]:
            upto = tail[c]
            block = sa[upto + 1 : seen + 1][::-1]
            j = block[block > 0] - 1
            j = j[smaller[j]]
            _place(sa, tail, s[j], j, True)
            seen = upto
        block = sa[start[c] : head[c]][::-1]
        j = block[block > 0] - 1
        j = j[smaller[j]]
        _place(sa, tail, s[j], j, True)
    return sa


def _induce_by_scan(s, smaller, lms_sorted, size):
    """The same order, one suffix after the other: for alphabets so large that most buckets hold a few suffixes."""
    n = len(s)
    s = s.astype(np.int64)
    ends = np.cumsum(size)
    head, tail = (ends - size).tolist(), (ends - 1).tolist()
    bucket = s[lms_sorted]
    order = np.argsort(bucket, kind="stable")
    lms, bucket = lms_sorted[order], bucket[order]
    left = len(lms) - np.arange(len(lms)) - 1 - (len(lms) - np.searchsorted(bucket, bucket, "right"))
    first = np.full(n, -1, np.int64)
    first[ends[bucket] - 1 - left] = lms
    sa = first.tolist()
    # the bucket that a suffix's left neighbour goes to, -1 for none; the entry past the end serves empty slots
    larger = np.full(n + 1, -1, np.int64)
    larger[1:n] = np.where(smaller[: n - 1], -1, s[:-1])
    into = larger.tolist()
    if not smaller[n - 1]:
        c = int(s[n - 1])
        sa[head[c]] = n - 1
        head[c] += 1
    for j in sa:  # sees what the loop itself writes further on
        c = into[j]
        if c >= 0:
            at = head[c]
            sa[at] = j - 1
            head[c] = at + 1
    larger[1:n] = np.where(smaller[: n - 1], s[:-1], -1)
    into = larger.tolist()
    for j in reversed(sa):
        c = into[j]
        if c >= 0:
            at = tail[c]
            sa[at] = j - 1
            tail[c] = at - 1
    return np.array(sa, np.int32)


def suffix_array(s: np.ndarray, alphabet: int | None = None) -> np.ndarray:
    """Suffix array of non-negative integers; a shorter suffix sorts before its extensions."""
    s = np.asarray(s)
    n = len(s)
    if n < 2:
        return np.arange(n, dtype=np.int64)
    k = int(alphabet or s.max() + 1)
    waves = k * WAVE_SHARE <= n
    s = s.astype(np.uint16 if k < 1 << 16 else np.int32)
    induce = _induce if waves else _induce_by_scan
    size = np.bincount(s, minlength=k)
    smaller = _classify(s)
    is_lms = smaller[1:n] & ~smaller[: n - 1]
    lms = np.flatnonzero(is_lms) + 1
    if len(lms) > 1:
        sa = induce(s, smaller, lms.astype(np.int32), size)
        mark = np.zeros(n, bool)
        mark[lms] = True
        by_substring = sa[mark[sa]]
        names = _names(s, smaller, lms, by_substring)
        order = np.argsort(names, kind="stable") if names.max() + 1 == len(lms) else suffix_array(names, int(names.max()) + 1)
        lms = lms[order]
    return induce(s, smaller, lms.astype(np.int32), size)


def _names(s, smaller, lms, by_substring):
    """Rank of each leftmost-smaller substring among the distinct ones, in text order."""
    n = len(s)
    length = np.empty(n + 1, np.int64)
    length[lms] = np.diff(np.append(lms, n)) + 1
    prev, cur = by_substring[:-1].astype(np.int64), by_substring[1:].astype(np.int64)
    same = length[prev] == length[cur]
    same[(prev == lms[-1]) | (cur == lms[-1])] = False  # the last one ends with the text's end
    live = np.flatnonzero(same)
    depth = 0
    while len(live):
        a, b = prev[live] + depth, cur[live] + depth
        eq = (s[a] == s[b]) & (smaller[a] == smaller[b])
        same[live[~eq]] = False
        live = live[eq]
        depth += 1
        live = live[length[prev[live]] > depth]
    rank = np.concatenate(([0], np.cumsum(~same)))
    out = np.empty(n, np.int64)
    out[by_substring] = rank
    return out[lms]


def common_prefixes(s: np.ndarray, sa: np.ndarray, cap: int) -> tuple[np.ndarray, np.ndarray]:
    """(plcp, phi): phi[i] is the suffix before i in sa (-1 for the first), plcp[i] their common prefix.

    Values are exact up to ``cap`` and at least ``cap`` beyond it.
    """
    n = len(s)
    phi = np.full(n, -1, np.int64)
    phi[sa[1:]] = sa[:-1]
    i = np.arange(n)
    irreducible = np.ones(n, bool)
    j = phi[1:]
    irreducible[1:] = (phi[:-1] < 0) | (j <= 0)
    ok = np.flatnonzero(~irreducible[1:]) + 1
    irreducible[ok] = s[ok - 1] != s[phi[ok] - 1]
    heads = np.flatnonzero(irreducible)
    value = np.zeros(len(heads), np.int64)
    live = np.flatnonzero(phi[heads] >= 0)
    padded = np.concatenate((s, np.zeros(16, s.dtype)))
    a, b = heads[live], phi[heads[live]]
    depth = 0
    # two suffixes differ at the latest where the shorter one ends
    room = n - np.maximum(a, b)
    while len(live):
        eq = (padded[a + depth] == padded[b + depth]) & (depth < room)
        value[live[~eq]] = depth
        live, a, b, room = live[eq], a[eq], b[eq], room[eq]
        depth += 1
        if depth >= 1 << 62 or (depth >= cap and len(live)):
            # beyond the cap only the fact matters, but values must survive the subtraction that follows
            ext = np.full(len(live), depth)
            run = np.arange(len(live))
            d = depth
            while len(run):
                e = (padded[a[run] + d] == padded[b[run] + d]) & (d < room[run])
                ext[run[~e]] = d
                run = run[e]
                d += 1
            value[live] = ext
            break
    last = np.maximum.accumulate(np.where(irreducible, i, 0))
    at = np.zeros(n, np.int64)
    at[heads] = value
    plcp = np.maximum(at[last] - (i - last), 0)
    return plcp, phi
