"""Suffix arrays by induced sorting, in NumPy, with permuted common prefixes.

Suffixes are classified as smaller (S) or larger (L) than their right neighbour. One induction sweep from the leftmost smaller (LMS)
positions, dealt by their first symbol, sorts the substrings between them; equal substrings get one name, and the string of names is
sorted by the same method, recursively, where names repeat. From the order of the LMS suffixes a second sweep induces that of all
others. Every level is linear in its text. Small alphabets (bytes) are swept bucket by bucket, each bucket in vector batches (a batch is
what earlier batches have put there); the names of deeper levels, with few suffixes a bucket, are swept symbol by symbol.
"""

from __future__ import annotations

import numpy as np

BATCHED = 300  # alphabets up to this size are swept in batches


def _types(s: np.ndarray) -> np.ndarray:
    """True where a suffix is smaller than its right neighbour; the end of the text is smaller than any symbol."""
    n = len(s)
    differs = np.ones(n, bool)
    rises = np.zeros(n, bool)
    differs[:-1] = s[:-1] != s[1:]
    rises[:-1] = s[:-1] < s[1:]
    at = np.where(differs, np.arange(n), n)
    nearest = np.minimum.accumulate(at[::-1])[::-1]
    return rises[nearest]


def _names(u: np.ndarray, lms: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Ranks of the LMS substrings, equal ones sharing one, from their sorted ``order``: neighbours are compared in full.

    All substrings together are about as long as the text, so this is linear. ``u`` holds symbol and type. The last substring
    runs into the end of the text and equals no other.
    """
    m = len(lms)
    length = np.append(np.diff(lms) + 1, 0)
    a, b = order[:-1], order[1:]
    maybe = np.flatnonzero((length[a] == length[b]) & (length[a] > 0))
    new = np.ones(m, bool)
    if len(maybe):
        n = length[a[maybe]]
        ends = np.cumsum(n)
        step = np.arange(int(ends[-1])) - np.repeat(ends - n, n)
        differ = u[np.repeat(lms[a[maybe]], n) + step] != u[np.repeat(lms[b[maybe]], n) + step]
        new[maybe + 1] = np.add.reduceat(differ, ends - n) > 0
    rank = np.empty(m, np.int64)
    rank[order] = np.cumsum(new) - 1
    return rank


def _induce(s: np.ndarray, small: np.ndarray, lms_sorted: np.ndarray) -> np.ndarray:
    """Both sweeps over the buckets of a small alphabet."""
    n, size = len(s), int(s.max()) + 1
    count = np.bincount(s, minlength=size)
    larger = np.bincount(s[~small], minlength=size)
    end = np.cumsum(count)
    start = end - count
    split = start + larger
    out = np.full(n, -1, np.int64)
    head = start.copy()
    lms_at = np.searchsorted(s[lms_sorted], np.arange(size + 1))

    def put(batch: np.ndarray, want: bool, at: np.ndarray, sign: int) -> None:
        p = batch[batch > 0] - 1
        p = p[small[p] == want]
        if not len(p):
            return
        c = s[p]
        order = np.argsort(c, kind="stable")
        p, c = p[order], c[order]
        used, first, n_each = np.unique(c, return_index=True, return_counts=True)
        within = np.arange(len(c)) - np.repeat(first, n_each)
        base = np.repeat(at[used], n_each)
        out[base + within if sign > 0 else base - 1 - within] = p
        at[used] += sign * n_each

    put(np.array([n]), False, head, 1)
    buckets = np.flatnonzero(count).tolist()
    for c in buckets:
        lo = int(start[c])
        while lo < head[c]:
            hi = int(head[c])
            put(out[lo:hi], False, head, 1)
            lo = hi
        put(lms_sorted[lms_at[c] : lms_at[c + 1]], False, head, 1)
    tail = end.copy()
    for c in reversed(buckets):
        hi = int(end[c])
        while tail[c] < hi:
            lo = int(tail[c])
            put(out[lo:hi][::-1], True, tail, -1)
            hi = lo
        put(out[start[c] : split[c]][::-1], True, tail, -1)
    return out


def _induce_plain(s: np.ndarray, small: np.ndarray, lms_sorted: np.ndarray) -> np.ndarray:
    """Both sweeps symbol by symbol, for alphabets with few suffixes a bucket."""
    n = len(s)
    ends = np.cumsum(np.bincount(s))
    symbols, rises, out = s.tolist(), small.tolist(), [-1] * n
    tail = ends.tolist()
    for p in lms_sorted[::-1].tolist():
        c = symbols[p]
        tail[c] -= 1
        out[tail[c]] = p
    head = np.concatenate(([0], ends[:-1])).tolist()
    c = symbols[n - 1]
    out[head[c]] = n - 1
    head[c] += 1
    for i in range(n):
        p = out[i] - 1
        if p >= 0 and not rises[p]:
            c = symbols[p]
            out[head[c]] = p
            head[c] += 1
    tail = ends.tolist()
    for i in range(n - 1, -1, -1):
        p = out[i] - 1
        if p >= 0 and rises[p]:
            c = symbols[p]
            tail[c] -= 1
            out[tail[c]] = p
    return np.array(out, np.int64)


def suffix_array(s: np.ndarray) -> np.ndarray:
    """Start positions of all suffixes of ``s`` (non-negative integers) in lexicographic order."""
    s = s.astype(np.int64)
    n = len(s)
    if n < 2:
        return np.arange(n)
    small = _types(s)
    starts = np.zeros(n, bool)
    starts[1:] = small[1:] & ~small[:-1]
    lms = np.flatnonzero(starts)
    sweep = _induce if int(s.max()) < BATCHED else _induce_plain
    if not len(lms):
        return sweep(s, small, lms)
    # a sweep from the LMS positions by first symbol alone sorts their substrings
    rough = sweep(s, small, lms[np.argsort(s[lms], kind="stable")])
    place = np.empty(n, np.int64)
    place[lms] = np.arange(len(lms))
    order = place[rough[starts[rough]]]
    names = _names(2 * s + small, lms, order)
    if int(names.max()) + 1 < len(lms):
        order = suffix_array(names)
    return sweep(s, small, lms[order])


def permuted_lcp(s: np.ndarray, sa: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each position the length it shares with its predecessor in suffix order, and that predecessor (-1: none).

    Where the symbols before a position and before its predecessor agree, the length is one less than at the position
    before; only the other positions are compared, eight symbols at a time.
    """
    n = len(s)
    phi = np.full(n, -1, np.int64)
    phi[sa[1:]] = sa[:-1]
    i = np.arange(n)
    ok = phi >= 0
    same = np.zeros(n, bool)
    inner = ok & (i > 0) & (phi > 0)
    same[inner] = s[i[inner] - 1] == s[phi[inner] - 1]
    follows = np.zeros(n, bool)
    follows[1:] = same[1:] & ok[:-1] & (phi[1:] == phi[:-1] + 1)
    plcp = np.zeros(n, np.int64)
    todo = np.flatnonzero(ok & ~follows)
    buf = np.concatenate([s.astype(np.uint8), np.zeros(16, np.uint8)])
    words = np.ndarray((n + 8,), "<u8", buf, strides=(1,))
    length = 0
    while len(todo):
        a, b = todo + length, phi[todo] + length
        room = n - np.maximum(a, b)
        x = words[np.minimum(a, n)] ^ words[np.minimum(b, n)]
        low = x & (~x + np.uint64(1))
        first = np.where(x == 0, 8, np.bitwise_count(low - np.uint64(1)).astype(np.int64) // 8)
        got = np.minimum(first, np.maximum(room, 0))
        plcp[todo] += got
        todo = todo[(got == 8) & (room > 8)]
        length += 8
    lead = np.maximum.accumulate(np.where(follows, 0, i))
    plcp = np.where(follows, plcp[lead] - (i - lead), plcp)
    return plcp, phi
