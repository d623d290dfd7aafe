"""Suffix arrays by induced sorting, a bucket at a time in numpy, and permuted common prefixes."""

from __future__ import annotations

import numpy as np


def smaller_types(s: np.ndarray) -> np.ndarray:
    """True for suffixes smaller than their right neighbour; the last one counts as such."""
    n = len(s)
    step = np.zeros(n, np.int8)
    step[:-1] = np.sign(s[1:].astype(np.int64) - s[:-1])
    step[-1] = 1
    where = np.where(step != 0, np.arange(n), n)
    return step[np.minimum.accumulate(where[::-1])[::-1]] > 0


def _ranks(groups: np.ndarray) -> np.ndarray:
    """Rank of each element inside its run of equal values."""
    heads = np.flatnonzero(np.r_[True, groups[1:] != groups[:-1]])
    return np.arange(len(groups)) - np.repeat(heads, np.diff(np.r_[heads, len(groups)]))


def induce(s: np.ndarray, smaller: np.ndarray, seeds: np.ndarray, size: np.ndarray) -> np.ndarray:
    """All suffixes in order, given leftmost-smaller ones in `seeds` (in order inside each bucket).

    The larger ones are drawn from the left, bucket by bucket, then the smaller ones from the
    right.  A slice of a bucket is drawn at once; it is repeated while it draws into its own bucket.
    """
    n, kinds = len(s), len(size)
    end = np.cumsum(size)
    start = end - size
    out = np.full(n, -1, np.int64)
    by = s[seeds]
    order = np.argsort(by, kind="stable")
    placed, by = seeds[order], by[order]
    many = np.bincount(by, minlength=kinds)
    out[end[by] - many[by] + _ranks(by)] = placed
    tails = end - many

    def draw(j: np.ndarray, kind: bool) -> tuple[np.ndarray, np.ndarray]:
        j = j[j > 0] - 1
        j = j[smaller[j] == kind]
        c = s[j]
        o = np.argsort(c, kind="stable")
        return j[o], c[o]

    head = start.copy()
    for c in range(kinds):
        if not size[c]:
            continue
        at = start[c]
        while at < head[c]:
            to = head[c]
            j, k = draw(out[at:to], False)
            if len(j):
                out[head[k] + _ranks(k)] = j
                head += np.bincount(k, minlength=kinds)
            at = to
        if tails[c] < end[c]:
            j, k = draw(out[tails[c] : end[c]], False)
            if len(j):
                out[head[k] + _ranks(k)] = j
                head += np.bincount(k, minlength=kinds)
    tail = end.copy()
    out[0] = n - 1
    for c in range(kinds - 1, -1, -1):
        if not size[c]:
            continue
        if c == s[n - 1]:
            break  # the end mark has a bucket of its own, the first one
        at = end[c]
        while at > tail[c]:
            to = tail[c]
            j, k = draw(out[to:at][::-1], True)
            if len(j):
                out[tail[k] - 1 - _ranks(k)] = j
                tail -= np.bincount(k, minlength=kinds)
            at = to
        if start[c] < head[c]:
            j, k = draw(out[start[c] : head[c]][::-1], True)
            if len(j):
                out[tail[k] - 1 - _ranks(k)] = j
                tail -= np.bincount(k, minlength=kinds)
    return out


def names_of(s: np.ndarray, places: np.ndarray, ordered: np.ndarray) -> tuple[np.ndarray, int]:
    """A number for each substring from one place to the next, equal for equal ones, in their order."""
    nxt = np.full(len(s), len(s) - 1, np.int64)
    nxt[places[:-1]] = places[1:]
    length = nxt[ordered] - ordered + 1
    same = np.zeros(len(ordered), bool)
    live = np.flatnonzero(length[1:] == length[:-1]) + 1
    same[live] = True
    k = 0
    while len(live):
        live = live[length[live] > k]
        bad = s[ordered[live] + k] != s[ordered[live - 1] + k]
        same[live[bad]] = False
        live = live[~bad]
        k += 1
    ids = np.cumsum(~same) - 1
    name = np.empty(len(s), np.int64)
    name[ordered] = ids
    return name[places], int(ids[-1]) + 1


def double_ranks(s: np.ndarray) -> np.ndarray:
    """Suffix order of a sequence over a large alphabet, by doubling the compared length."""
    n = len(s)
    rank, step = s.astype(np.int64), 1
    while True:
        key = rank * (n + 1)
        key[: n - step] += rank[step:] + 1
        order = np.argsort(key)
        key = key[order]
        new = np.cumsum(np.r_[False, key[1:] != key[:-1]])
        rank = np.empty(n, np.int64)
        rank[order] = new
        if new[-1] == n - 1 or step >= n:
            return order
        step *= 2


def suffix_array(s: np.ndarray) -> np.ndarray:
    """Suffix array of s, whose last element must be its only smallest one."""
    n = len(s)
    if n < 64:
        return double_ranks(np.unique(s, return_inverse=True)[1])
    kinds = int(s.max()) + 1
    size = np.bincount(s, minlength=kinds)
    smaller = smaller_types(s)
    places = np.flatnonzero(smaller[1:] & ~smaller[:-1]) + 1
    ordered = induce(s, smaller, places, size)
    mark = np.zeros(n, bool)
    mark[places] = True
    ordered = ordered[mark[ordered]]
    names, count = names_of(s, places, ordered)
    if count == len(places):
        return induce(s, smaller, ordered, size)
    # Bucket-wise steps pay only while buckets are few; a large alphabet is ranked by doubling.
    below = suffix_array(names) if count * 64 < len(names) else double_ranks(names)
    return induce(s, smaller, places[below], size)


def permuted_prefixes(s: np.ndarray, order: np.ndarray, block: int = 32) -> np.ndarray:
    """For each place, the length that its suffix shares with the suffix before it in order.

    Where the left neighbours of both agree the length is one less than at the place before;
    only the other places are compared, a block of symbols at a time.
    """
    n = len(s)
    before = np.full(n, -1, np.int64)
    before[order[1:]] = order[:-1]
    places = np.arange(n)
    other = np.maximum(before, 0)
    follows = (places > 0) & (before > 0)
    follows[1:] &= s[places[1:] - 1] == s[np.maximum(other[1:] - 1, 0)]
    direct = np.flatnonzero(~follows)
    length = np.zeros(n, np.int64)
    wide = np.concatenate([s, np.full(block, -1, s.dtype)])
    wide_b = np.concatenate([s, np.full(block, -2, s.dtype)])
    live = direct[before[direct] >= 0]
    done = np.zeros(len(live), np.int64)
    span = np.arange(block)
    while len(live):
        keep, kept = [], []
        for lo in range(0, len(live), 1 << 15):
            a, d = live[lo : lo + (1 << 15)], done[lo : lo + (1 << 15)]
            equal = wide[np.minimum(a + d, n)[:, None] + span] == wide_b[np.minimum(before[a] + d, n)[:, None] + span]
            run = np.where(equal.all(axis=1), block, equal.argmin(axis=1))
            length[a] = d + run
            more = run == block
            keep.append(a[more])
            kept.append(d[more] + block)
        live, done = np.concatenate(keep), np.concatenate(kept)
    last = np.maximum.accumulate(np.where(follows, 0, places))
    return length[last] - (places - last)
