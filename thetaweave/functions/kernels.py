"""Numpy kernels over one frozen block and the probes that visit it.

A block holds `m` tuples in arrival order with k fields; a probe sees the tuples whose arrival
place lies in [lo, hi), all of them for a fully live frozen block, a head of them for the
interval that is still open, a tail of them where expiry cuts a block.  Every method returns,
for each probe, the number of matches and the sum of the matching ids, and adds to counters of
its work; they differ only in how they get there.
"""

from __future__ import annotations

from functools import cached_property

import numpy as np

COUNTERS = ("comparisons", "bits_set", "bits_scanned", "hashed", "leaves")
CELLS = 1 << 22  # of a bit matrix of some probes over a block


def bounds(v: np.ndarray, p: np.ndarray, op: str) -> tuple[np.ndarray, np.ndarray]:
    """The run [a, b) of sorted v that satisfies p op v; for != the run that does not."""
    m = len(v)
    lb, ub = np.searchsorted(v, p, "left"), np.searchsorted(v, p, "right")
    zero, all_ = np.zeros(len(p), np.int64), np.full(len(p), m)
    return {"<": (ub, all_), "<=": (lb, all_), ">": (zero, lb), ">=": (zero, ub), "=": (lb, ub), "!=": (lb, ub)}[op]


def band_bounds(v: np.ndarray, p: np.ndarray, width: float, closed: bool) -> tuple[np.ndarray, np.ndarray]:
    """The run of sorted v with abs(p - v) under width, as the rounded subtraction itself decides it."""
    first, past = ("left", "right") if closed else ("right", "left")
    return settle_band(v, p, np.searchsorted(v, p - width, first), np.searchsorted(v, p + width, past), width, closed)


def settle_band(v: np.ndarray, p: np.ndarray, a: np.ndarray, b: np.ndarray, width: float, closed: bool) -> tuple[np.ndarray, np.ndarray]:
    """The exact run from one that rounding has made too long or too short; equal values come and go together."""
    m = len(v)
    near = (lambda x, y: np.abs(x - y) <= width) if closed else (lambda x, y: np.abs(x - y) < width)
    if not m:
        return a, b
    at = lambda i: v[np.clip(i, 0, m - 1)]

    def past(place, go, value, side):
        place = place.copy()
        place[go] = np.searchsorted(v, value[go], side)
        return place

    while (go := (a > 0) & near(p, at(a - 1))).any():
        a = past(a, go, at(a - 1), "left")
    while (go := (a < b) & ~near(p, at(a))).any():
        a = past(a, go, at(a), "right")
    while (go := (b < m) & near(p, at(b))).any():
        b = past(b, go, at(b), "right")
    while (go := (b > a) & ~near(p, at(b - 1))).any():
        b = past(b, go, at(b - 1), "left")
    return a, np.maximum(a, b)


def run_of(v: np.ndarray, p: np.ndarray, test: tuple) -> tuple[np.ndarray, np.ndarray]:
    return bounds(v, p, test[1]) if test[0] == "cmp" else band_bounds(v, p, test[1], test[2])


def permutation(order_a: np.ndarray, order_b: np.ndarray) -> np.ndarray:
    """For each tuple in order b, its rank in order a."""
    rank = np.empty(len(order_a), np.int64)
    rank[order_a] = np.arange(len(order_a))
    return rank[order_b]


def offsets(r_sorted: np.ndarray, s_sorted: np.ndarray, side: str = "left") -> np.ndarray:
    """For each value of r in order, its place among s: one pass over both, as both are sorted."""
    return np.searchsorted(s_sorted, r_sorted, side)


def bracketed(own_sorted: np.ndarray, own_offsets: np.ndarray, other_sorted: np.ndarray, p: np.ndarray, side: str = "left") -> np.ndarray:
    """Lower (or, side 'right', upper) bound of p in other_sorted, searched only between the offsets of p's own neighbours.

    The neighbour's offset alone would miss values that lie between it and p.
    """
    m = len(other_sorted)
    if not len(own_sorted) or not m:
        return np.searchsorted(other_sorted, p, side)
    at = np.searchsorted(own_sorted, p, side)
    lo = np.where(at > 0, own_offsets[np.maximum(at - 1, 0)], 0)
    hi = np.where(at < len(own_sorted), own_offsets[np.minimum(at, len(own_offsets) - 1)], m)
    while (open_ := lo < hi).any():
        mid = (lo + hi) // 2
        v = other_sorted[np.minimum(mid, m - 1)]
        less = open_ & (_less(v, p) | ((v == p) | np.isnan(v) & np.isnan(p) if side == "right" else False))
        lo, hi = np.where(less, mid + 1, lo), np.where(open_ & ~less, mid, hi)
    return lo


class Wavelet:
    """Counts and id sums of a permutation's values in a value range within a place range.

    One level for each bit of the values; a query walks the levels with two places, so all
    probes together cost one vector step for each level.
    """

    def __init__(self, values: np.ndarray, weights: np.ndarray, bits: int = 0):
        self.bits = bits or max(1, int(len(values)).bit_length())
        self.levels = []
        v, w = values.astype(np.int64), weights.astype(np.int64)
        total = lambda x: np.concatenate([[0], np.cumsum(x)])
        for bit in range(self.bits - 1, -1, -1):
            one = v >> bit & 1 == 1
            zeros = total(~one)
            self.levels.append((bit, zeros, int(zeros[-1]), total(np.where(one, 0, w))))
            to = np.where(one, zeros[-1] + np.arange(len(v)) - zeros[:-1], zeros[:-1])
            v[to], w[to] = v.copy(), w.copy()

    def below(self, a: np.ndarray, b: np.ndarray, top: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Number and weight sum of places in [a, b) whose value is under top."""
        a, b = a.astype(np.int64), b.astype(np.int64)
        count, weight = np.zeros(len(a), np.int64), np.zeros(len(a), np.int64)
        full = top >> self.bits > 0
        for bit, zeros, many, sums in self.levels:
            za, zb = zeros[a], zeros[b]
            one = (top >> bit & 1 == 1) | full
            count += np.where(one, zb - za, 0)
            weight += np.where(one, sums[b] - sums[a], 0)
            a, b = np.where(one, many + a - za, za), np.where(one, many + b - zb, zb)
        return count, weight


class Block:
    """Sorted fields, orders and permutation of some tuples in arrival order; NULL operands take part in nothing.

    A frozen block is built once; `orders` gives what freezing has already sorted.
    """

    def __init__(self, ids: np.ndarray, fields: list[np.ndarray], orders: list[np.ndarray] | None = None):
        known = np.ones(len(ids), bool)
        for f, valid in fields:
            known &= valid
        self.place = np.flatnonzero(known)
        self.ids = ids[known]
        self.fields = [f[known] for f, _ in fields]
        self.m = len(self.ids)
        self.orders = orders if orders is not None else [np.argsort(f, kind="stable") for f in self.fields]
        self.sorted = [f[o] for f, o in zip(self.fields, self.orders)]

    def head(self, hi: np.ndarray) -> np.ndarray:
        """Number of known tuples among the first hi arrivals."""
        return np.searchsorted(self.place, hi, "left")

    @cached_property
    def ranks(self) -> list[np.ndarray]:
        """The place of each tuple in the order of each field."""
        return [permutation(o, np.arange(self.m)) for o in self.orders]

    @cached_property
    def perm(self) -> np.ndarray:
        """For each tuple in order of the second field, its rank in order of the first."""
        return permutation(self.orders[0], self.orders[1])

    @cached_property
    def tree(self) -> Wavelet:
        return Wavelet(self.perm, self.ids[self.orders[1]])

    @cached_property
    def packed(self) -> list[PackedTree]:
        return [PackedTree(v) for v in self.sorted]


def _ragged(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Probe number and place for every place of every run [a, b)."""
    n = np.maximum(b - a, 0)
    owner = np.repeat(np.arange(len(a)), n)
    return owner, np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(a, n)


def _lots(a, b, most: int = 1 << 21):
    """Slices of probes whose runs hold about `most` places together."""
    n = np.cumsum(np.maximum(b - a, 0))
    at = 0
    while at < len(n):
        base = n[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(n, base + most, "right")))
        yield slice(at, to)
        at = to


def pairs_of(block: Block, probes: list[np.ndarray], tests: list[tuple], lo: np.ndarray, hi: np.ndarray, work: dict) -> tuple[np.ndarray, np.ndarray]:
    """(probe number, block tuple) of every match: gather the narrowest run and test the other fields there."""
    if not block.m or not len(lo):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    spans = [run_of(v, p, t) if t[1:] != ("!=",) else (np.zeros(len(p), np.int64), np.full(len(p), block.m)) for v, p, t in zip(block.sorted, probes, tests)]
    lead = np.stack([b - a for a, b in spans]).argmin(axis=0)
    owners, tuples = [], []
    for k, (a, b) in enumerate(spans):
        mine = np.flatnonzero(lead == k)
        for lot in _lots(a[mine], b[mine]):
            at = mine[lot]
            owner, place = _ragged(a[at], b[at])
            owner, tup = at[owner], block.orders[k][place]
            work["bits_scanned"] += len(tup)
            keep = (tup >= lo[owner]) & (tup < hi[owner])
            for j, t in enumerate(tests):
                if j != k or t[1:] == ("!=",):
                    keep &= holds(probes[j][owner], block.fields[j][tup], t)
            owners.append(owner[keep])
            tuples.append(tup[keep])
    return np.concatenate(owners), np.concatenate(tuples)


def holds(p: np.ndarray, v: np.ndarray, test: tuple) -> np.ndarray:
    """The test itself; NaN is equal to itself and above all others."""
    if test[0] == "band":
        gap = np.abs(p - v)
        return gap <= test[1] if test[2] else gap < test[1]
    pn, vn = np.isnan(p), np.isnan(v)
    same, less, more = (p == v) | (pn & vn), (p < v) | (vn & ~pn), (p > v) | (pn & ~vn)
    return {"<": less, "<=": less | same, ">": more, ">=": more | same, "=": same, "!=": ~same}[test[1]]


def _rank_query(tree: Wavelet, spans):
    """Matches of two runs through the permutation, for probes that see the whole of the given tuples."""
    (a0, a1), (b0, b1) = spans
    c1, s1 = tree.below(b0, b1, np.maximum(a1, a0))
    c0, s0 = tree.below(b0, b1, a0)
    return c1 - c0, s1 - s0


def by_permutation(block: Block, probes, tests, lo, hi, work) -> tuple[np.ndarray, np.ndarray]:
    """Two conjuncts through the permutation array; the open head of an interval through sorted runs.

    A head of h tuples is the union of at most log2(h) aligned runs of doubling size; each
    level of runs is sorted once for all probes, and short rests are compared directly.
    """
    n = len(lo)
    if len(tests) != 2 or any(t[1:] == ("!=",) for t in tests):
        return by_pairs(block, probes, tests, lo, hi, work)
    count, total = np.zeros(n, np.int64), np.zeros(n, np.int64)
    if not block.m or not n:
        return count, total
    whole = (hi >= block.m) & (lo <= 0)
    at = np.flatnonzero(whole)
    if len(at):
        spans = [run_of(v, p[at], t) for v, p, t in zip(block.sorted, probes, tests)]
        count[at], total[at] = _rank_query(block.tree, spans)
        work["comparisons"] += len(at) * 4 * block.m.bit_length()
    at = np.flatnonzero(~whole & (hi > np.maximum(lo, 0)))
    if len(at):
        count[at], total[at] = _part(block, [run_of(v, p[at], t) for v, p, t in zip(block.sorted, probes, tests)], lo[at], hi[at], work)
    return count, total


def _part(block: Block, spans, lo, hi, work):
    """Matches of two runs among the tuples that arrived in [lo, hi): those of the head up to hi less those of the head up to lo."""
    count, total = np.zeros(len(lo), np.int64), np.zeros(len(lo), np.int64)
    for part, sign in ((hi, 1), (lo, -1)):
        at = np.argsort(part, kind="stable")  # neighbours meet the same runs
        at = at[part[at] > 0]
        if len(at):
            c, s = _heads(block, [(a[at], b[at]) for a, b in spans], np.minimum(part[at], block.m), work)
            count[at] += sign * c
            total[at] += sign * s
    return count, total


def _tails(block: Block, probes, tests, lo, head, work, small: int):
    """What lies behind the last aligned run of `small` tuples of each head, compared directly."""
    count, total = np.zeros(len(head), np.int64), np.zeros(len(head), np.int64)
    tail = head & (small - 1)
    at = np.flatnonzero(tail)
    step = max(1, CELLS // small)
    for lot in range(0, len(at), step):
        own = at[lot : lot + step]
        place = (head[own] - tail[own])[:, None] + np.arange(small)
        seen = (np.arange(small) < tail[own][:, None]) & (place >= lo[own][:, None])
        place = np.minimum(place, block.m - 1)
        for p, f, t in zip(probes, block.fields, tests):
            seen &= holds(np.broadcast_to(p[own][:, None], seen.shape), f[place], t)
        work["bits_set"] += int(tail[own].sum()) * len(tests)
        count[own] += seen.sum(axis=1)
        total[own] += np.where(seen, block.ids[place], 0).sum(axis=1)
    return count, total


def _heads(block: Block, spans, head, work, small: int = 64):
    """Matches of two runs among the first `head` tuples: aligned runs of doubling size, and what lies behind the last
    of them one by one.  A tuple's ranks in the whole block stand for its operands, so that no value is searched again.
    """
    count, total = np.zeros(len(head), np.int64), np.zeros(len(head), np.int64)
    at = np.flatnonzero(head & (small - 1))
    step = max(1, CELLS // small)
    for lot in range(0, len(at), step):
        own = at[lot : lot + step]
        tail = head[own] & (small - 1)
        place = (head[own] - tail)[:, None] + np.arange(small)
        seen = np.arange(small) < tail[:, None]
        place = np.minimum(place, block.m - 1)
        for (a, b), rank in zip(spans, block.ranks):
            rank = rank[place]
            seen &= (rank >= a[own][:, None]) & (rank < b[own][:, None])
        work["bits_set"] += int(tail.sum()) * len(spans)
        count[own] += seen.sum(axis=1)
        total[own] += np.where(seen, block.ids[place], 0).sum(axis=1)
    size = small
    while size <= int(head.max()):
        at = np.flatnonzero(head & size)
        if len(at):
            used = block.m // size * size
            start = (head[at] // (2 * size)) * 2 * size  # the aligned run of this size inside the head
            inside, orders = [], []
            for (a, b), order, rank in zip(spans, block.orders, block.ranks):
                order = order[order < used]
                run = order // size
                order = order[np.argsort(run.astype(np.uint16) if used // size < 1 << 16 else run, kind="stable")]
                key = order // size * block.m + rank[order]
                first = start // size * block.m
                inside.append((np.searchsorted(key, first + a[at]), np.searchsorted(key, first + b[at])))
                orders.append(order)
            inside[0] = tuple(x - start for x in inside[0])  # the tree holds ranks inside a run
            c, s = _rank_query(Wavelet(permutation(*orders) % size, block.ids[orders[1]], size.bit_length()), inside)
            count[at] += c
            total[at] += s
            work["comparisons"] += len(at) * 4 * size.bit_length()
        size *= 2
    return count, total


def by_pairs(block, probes, tests, lo, hi, work):
    owner, tup = pairs_of(block, probes, tests, lo, hi, work)
    return np.bincount(owner, minlength=len(lo)), np.bincount(owner, weights=block.ids[tup], minlength=len(lo)).astype(np.int64)


def _runs_for(test, a, b, m):
    """The places that satisfy the test for each probe: one run, or two for inequality."""
    if test[1:] == ("!=",):
        return [(np.zeros_like(a), a), (b, np.full_like(b, m))]
    return [(a, b)]


def _gathered(block, k, runs, lot):
    """(owner, tuple) of all places of some probes' runs in field k; owners count from the start of the lot."""
    parts = [_ragged(a[lot], b[lot]) for a, b in runs]
    return np.concatenate([o for o, _ in parts]), block.orders[k][np.concatenate([p for _, p in parts])]


def _answers(n, lots_, found, block, lo, hi):
    """Counts and id sums over lots, where found(lot) gives (owner, tuple) of what satisfies all tests."""
    count, total = np.zeros(n, np.int64), np.zeros(n, np.int64)
    for lot in lots_:
        owner, tup = found(lot)
        at = np.arange(lot.start, lot.stop)
        keep = (tup >= lo[lot][owner]) & (tup < hi[lot][owner])
        owner, tup = owner[keep], tup[keep]
        count[at] = np.bincount(owner, minlength=len(at))
        total[at] = np.bincount(owner, weights=block.ids[tup], minlength=len(at)).astype(np.int64)
    return count, total


def _slices(n: int, m: int):
    """Lots of probes whose bit arrays over m tuples fill CELLS bits together."""
    step = max(1, CELLS // max(m, 1))
    return [slice(at, min(at + step, n)) for at in range(0, n, step)]


def _bits_of(spans_of, block, tests, work):
    """found() for _answers: a bit array for each conjunct and probe, all of them intersected."""

    def found(lot):
        n = lot.stop - lot.start
        met = None
        for k, test in enumerate(tests):
            owner, tup = _gathered(block, k, _runs_for(test, *spans_of[k], block.m), lot)
            own = np.zeros((n, block.m), bool)
            own[owner, tup] = True
            work["bits_set"] += len(tup)
            met = own if met is None else met & own
        work["bits_scanned"] += n * block.m
        return np.nonzero(met)

    return found


def _bits_read(spans_of, block, tests, work):
    """found() for _answers: the conjunct with fewer places in a lot sets bits, which the places of the next one read."""

    def found(lot):
        fewest_first = sorted(range(len(tests)), key=lambda k: sum(int(np.maximum(b[lot] - a[lot], 0).sum()) for a, b in _runs_for(tests[k], *spans_of[k], block.m)))
        owner = tup = None
        for k in fewest_first:
            o, t = _gathered(block, k, _runs_for(tests[k], *spans_of[k], block.m), lot)
            if owner is None:
                owner, tup = o, t
                continue
            bits = np.zeros((lot.stop - lot.start, block.m), bool)
            bits[owner, tup] = True
            work["bits_set"] += len(tup)
            work["bits_scanned"] += len(t)
            hit = bits[o, t]
            owner, tup = o[hit], t[hit]
        return owner, tup

    return found


def _bits_met(spans, block, tests, lo, hi, work):
    """Counts and id sums of probes whose conjuncts meet in bits.

    Narrow ranges set and read a bit for each of their places.  Two wide ones read bits that all probes share: one array
    for each halving of the first order, a bit for each tuple in the second order, with running counts and id sums; so
    a probe reads a few bits of each array, however many places its ranges hold.
    """
    count, total = np.zeros(len(lo), np.int64), np.zeros(len(lo), np.int64)
    places = np.full(len(lo), block.m >> 6)
    for t, (a, b) in zip(tests, spans):
        places += sum(np.maximum(y - x, 0) for x, y in _runs_for(t, a, b, block.m))
    two = len(tests) == 2 and all(t[1:] != ("!=",) for t in tests)
    levels = block.m.bit_length()
    whole = (hi >= block.m) & (lo <= 0)
    for at, steps in ((np.flatnonzero(whole), 2 * levels), (np.flatnonzero(~whole & (hi > np.maximum(lo, 0))), levels * levels)):
        if not len(at):
            continue
        own = [(a[at], b[at]) for a, b in spans]
        if not two or places[at].sum() <= steps * len(at):
            count[at], total[at] = _answers(len(at), _slices(len(at), block.m), _bits_read(own, block, tests, work), block, lo[at], hi[at])
        elif whole[at[0]]:
            count[at], total[at] = _rank_query(block.tree, own)
            work["bits_scanned"] += len(at) * 4 * levels
        else:
            count[at], total[at] = _part(block, own, lo[at], hi[at], work)
    return count, total


def _sets_of(spans_of, block, tests, work):
    """found() for _answers: an id set for each conjunct and probe, intersected by a table addressed by probe and place."""

    def found(lot):
        size = (lot.stop - lot.start) * max(block.m, 1)
        key = None
        for k, test in enumerate(tests):
            owner, tup = _gathered(block, k, _runs_for(test, *spans_of[k], block.m), lot)
            own = owner * np.int64(max(block.m, 1)) + tup
            work["hashed"] += len(own)
            if key is not None:
                held = np.zeros(size, bool)
                held[key] = True
                own = own[held[own]]
            key = own
        return key // max(block.m, 1), key % max(block.m, 1)

    return found


def _few(spans, tests, m):
    """Lots of probes whose runs hold a bounded number of places together."""
    size = sum(np.full_like(a, m) if t[1:] == ("!=",) else np.maximum(b - a, 0) for (a, b), t in zip(spans, tests))
    return list(_lots(np.zeros_like(size), size + (m >> 3)))  # and a table of their places


def _direct(block, probes, tests, work):
    """Runs of all fields by binary search over the whole sorted arrays."""
    work["comparisons"] += len(tests) * (len(probes[0]) if probes else 0) * 2 * max(1, block.m).bit_length()
    return [run_of(v, p, t) for v, p, t in zip(block.sorted, probes, tests)]


def by_bits(block, probes, tests, lo, hi, work):
    """A bit array for each conjunct, all of them intersected; ids are places in the slice."""
    spans = _direct(block, probes, tests, work)
    return _answers(len(lo), _slices(len(lo), block.m), _bits_of(spans, block, tests, work), block, lo, hi)


def by_hash(block, probes, tests, lo, hi, work):
    """An id set for each conjunct, intersected by hashing."""
    spans = _direct(block, probes, tests, work)
    return _answers(len(lo), _few(spans, tests, block.m), _sets_of(spans, block, tests, work), block, lo, hi)


def by_permutation_bits(search: str):
    def method(block, probes, tests, lo, hi, work):
        """The frozen probe bit by bit: the second field's range sets bits at the ranks that the permutation
        names, and the first field's range of the bit array is scanned.  Probes that see part of a block
        (the open interval) use a bit array for each conjunct.

        search 'offset': the bounds come from brackets between the offsets of the neighbours that
        the probe's value has in a sample of the column, and a search inside the bracket.
        """
        if len(tests) != 2 or any(t[1:] == ("!=",) for t in tests) or not block.m:
            return by_bits(block, probes, tests, lo, hi, work)
        count, total = np.zeros(len(lo), np.int64), np.zeros(len(lo), np.int64)
        whole = (hi >= block.m) & (lo <= 0)
        rest = np.flatnonzero(~whole & (hi > lo))
        if len(rest):
            count[rest], total[rest] = by_bits(block, [p[rest] for p in probes], tests, lo[rest], hi[rest], work)
        at = np.flatnonzero(whole)
        if not len(at):
            return count, total
        own = [p[at] for p in probes]
        if search == "offset":
            spans = [offset_run(v, p, t, work) for v, p, t in zip(block.sorted, own, tests)]
        else:
            spans = _direct(block, own, tests, work)
        (a0, a1), (b0, b1) = spans
        ids = block.ids[block.orders[0]]
        for lot in _slices(len(at), block.m):
            owner, place = _ragged(b0[lot], b1[lot])
            bits = np.zeros((lot.stop - lot.start, block.m), bool)
            bits[owner, block.perm[place]] = True
            work["bits_set"] += len(place)
            owner, rank = _ragged(a0[lot], a1[lot])
            work["bits_scanned"] += len(rank)
            hit = bits[owner, rank]
            owner, rank = owner[hit], rank[hit]
            count[at[lot]] = np.bincount(owner, minlength=len(bits))
            total[at[lot]] = np.bincount(owner, weights=ids[rank], minlength=len(bits)).astype(np.int64)
        return count, total

    return method


def offset_run(v: np.ndarray, p: np.ndarray, test: tuple, work: dict) -> tuple[np.ndarray, np.ndarray]:
    """run_of by an offset array: every eighth of the probes' own values, in order, is located in v by one pass over
    both, and what lies between two of them is searched only between their offsets."""
    if test[0] == "band":
        return band_bounds(v, p, test[1], test[2])
    own = np.unique(p)[::8]
    work["comparisons"] += len(own) + len(v) + len(p) * (max(1, len(own)).bit_length() + 1)
    lb = bracketed(own, offsets(own, v), v, p)
    ub = bracketed(own, offsets(own, v, "right"), v, p, "right")
    zero, all_ = np.zeros(len(p), np.int64), np.full(len(p), len(v))
    return {"<": (ub, all_), "<=": (lb, all_), ">": (zero, lb), ">=": (zero, ub), "=": (lb, ub)}[test[1]]


class PackedTree:
    """A static search tree in arrays: leaves of `fan` sorted values, children found by arithmetic."""

    def __init__(self, values: np.ndarray, fan: int = 32):
        self.values, self.fan, self.levels = values, fan, []
        self.known = int(np.searchsorted(values, np.nan))
        behind = np.full(2 * fan, np.nan)  # is above all probes, so that no node ends early
        self.leaves = np.concatenate([values, behind])
        level = values[fan - 1 :: fan]
        while len(level):
            self.levels.append(np.concatenate([level, behind]))
            if len(level) <= fan:
                break
            level = level[fan - 1 :: fan]
        self.levels.reverse()

    def _inside(self, level: np.ndarray, at: np.ndarray, p: np.ndarray, after: bool) -> np.ndarray:
        """The first place of level from at * fan on with a value not under p (or above it): one node for each probe, by halves."""
        at = at * self.fan
        step = 1 << (self.fan.bit_length() - 1)
        while step:
            v = level[at + (step - 1)]
            at += (v <= p if after else v < p) * step
            step >>= 1
        return at

    def search(self, p: np.ndarray, after: bool, work: dict) -> np.ndarray:
        """First places with a value not under p (or above p): down the separators, then in one leaf."""
        at = np.zeros(len(p), np.int64)
        for level in self.levels:
            at = self._inside(level, at, p, after)
            work["comparisons"] += len(p) * self.fan.bit_length()
        work["leaves"] += len(p)
        if not len(self.values):
            return at
        at = self._inside(self.leaves, np.minimum(at, (len(self.values) - 1) // self.fan), p, after)
        return np.where(np.isnan(p), len(self.values) if after else self.known, at)

    def run(self, p: np.ndarray, test: tuple, work: dict) -> tuple[np.ndarray, np.ndarray]:
        m = len(self.values)
        if test[0] == "band":
            a, b = self.search(p - test[1], not test[2], work), self.search(p + test[1], test[2], work)
            return settle_band(self.values, p, a, b, test[1], test[2])
        op = test[1]
        zero, all_ = np.zeros(len(p), np.int64), np.full(len(p), m)
        lb = self.search(p, False, work) if op in ("<=", ">", "=", "!=") else zero
        ub = self.search(p, True, work) if op in ("<", ">=", "=", "!=") else zero
        return {"<": (ub, all_), "<=": (lb, all_), ">": (zero, lb), ">=": (zero, ub), "=": (lb, ub), "!=": (lb, ub)}[op]


def _less(v, p):
    """v < p, with NaN above all others."""
    return (v < p) | (np.isnan(p) & ~np.isnan(v))


def by_packed(combine: str):
    def method(block, probes, tests, lo, hi, work):
        """A packed tree for each field; a range walks its leaves, and conjuncts meet in bits or id sets.  Bits of wide
        ranges meet level by level (`_bits_met`).
        """
        spans = [tree.run(p, t, work) for tree, p, t in zip(block.packed, probes, tests)]
        for (a, b), t in zip(spans, tests):
            work["leaves"] += sum(int((np.maximum(y - x, 0) // 32 + 1).sum()) for x, y in _runs_for(t, a, b, block.m))
        if combine == "bits":
            return _bits_met(spans, block, tests, lo, hi, work)
        return _answers(len(lo), _few(spans, tests, block.m), _sets_of(spans, block, tests, work), block, lo, hi)

    return method


def by_chain(block, probes, tests, lo, hi, work):
    """A chain of sub-indexes.  An archived one is a packed tree for each field, and what its ranges hold meets in a
    hash table; nothing links the orders of the fields.  The active one takes insertions: for each probe it is the
    set of sorted runs of doubling size that its head of the interval has grown to, each searched by itself.
    """
    count, total = np.zeros(len(lo), np.int64), np.zeros(len(lo), np.int64)
    whole = (hi >= block.m) & (lo <= 0)
    at = np.flatnonzero(whole)
    if len(at):
        spans = [tree.run(p[at], t, work) for tree, p, t in zip(block.packed, probes, tests)]
        count[at], total[at] = _answers(len(at), _few(spans, tests, block.m), _sets_of(spans, block, tests, work), block, lo[at], hi[at])
    rest = np.flatnonzero(~whole & (hi > lo))
    size = 64
    if len(rest):
        count[rest], total[rest] = _tails(block, [p[rest] for p in probes], tests, lo[rest], np.minimum(hi[rest], block.m), work, size)
    while len(rest) and size <= int(hi[rest].max()):
        own = rest[(np.minimum(hi[rest], block.m) & size) > 0]
        if len(own):
            head = np.minimum(hi[own], block.m)
            start = (head // (2 * size)) * 2 * size
            for s in np.unique(start).tolist():
                mine = own[start == s]
                run = Block(block.ids[s : s + size], [(f[s : s + size], np.ones(len(f[s : s + size]), bool)) for f in block.fields])
                work["comparisons"] += len(tests) * len(mine) * 2 * size.bit_length()
                spans = [run_of(v, p[mine], t) for v, p, t in zip(run.sorted, probes, tests)]
                c, t = _answers(len(mine), _few(spans, tests, run.m), _sets_of(spans, run, tests, work), run, lo[mine] - s, hi[mine] - s)
                count[mine] += c
                total[mine] += t
        size *= 2
    return count, total


class MergeTree:
    """One field of a partitioned merge tree: a packed tree over what was merged, and behind its separators at one depth
    a sorted run of later insertions for each range."""

    def __init__(self, values: np.ndarray, merged: int, depth: int):
        self.merged = merged
        self.old = np.argsort(values[:merged], kind="stable")
        self.tree = PackedTree(values[:merged][self.old])
        late = values[merged:]
        edges = np.linspace(0, merged, (1 << depth) + 1).astype(int)[1:-1]
        self.separators = self.tree.values[np.minimum(edges, max(merged - 1, 0))] if merged else values[:0]
        self.range_of = np.searchsorted(self.separators, late, "right")
        self.new = np.lexsort((late, self.range_of))
        self.heads = np.searchsorted(self.range_of[self.new], np.arange(len(self.separators) + 2))
        self.values = late[self.new]

    def runs(self, p: np.ndarray, test: tuple, work: dict) -> list[tuple[np.ndarray, np.ndarray]]:
        """Runs in the merged order, and in the order of insertions: border ranges are searched, those between are taken whole."""
        work["comparisons"] += len(p) * (len(self.separators) + 1).bit_length()
        near = np.clip(np.searchsorted(self.separators, p, "right"), 0, len(self.heads) - 2)
        work["leaves"] += len(p)
        work["comparisons"] += int(np.ceil(np.log2(np.maximum(self.heads[near + 1] - self.heads[near], 1) + 1)).sum())
        return [self.tree.run(p, test, work), run_of(self.values, p, test)]


def by_merge_tree(block, probes, tests, lo, hi, work, depth: int = 3):
    """Half of the tuples are merged; the others were inserted since, under the separators of the merged ones."""
    trees = [MergeTree(f, block.m // 2, depth) for f in block.fields]
    runs = [tree.runs(p, t, work) for tree, p, t in zip(trees, probes, tests)]

    def found(lot):
        met = None
        for tree, parts, test in zip(trees, runs, tests):
            own = np.zeros((lot.stop - lot.start, block.m), bool)
            for (a, b), order, base, m in zip(parts, (tree.old, tree.new), (0, tree.merged), (tree.merged, block.m - tree.merged)):
                for x, y in _runs_for(test, a, b, m):
                    owner, place = _ragged(x[lot], y[lot])
                    own[owner, order[place] + base] = True
                    work["bits_set"] += len(place)
            met = own if met is None else met & own
        work["bits_scanned"] += met.size
        return np.nonzero(met)

    return _answers(len(lo), _slices(len(lo), block.m), found, block, lo, hi)


def by_btree(block, probes, tests, lo, hi, work):
    """One ordered structure for each field over the whole window, one insertion and deletion at a time.

    A probe's tree holds the tuples in [lo, hi): all of them are found in the order of the block, of which
    they are a part.  Counted are the steps down a tree of that size for each search and for each update.
    """
    live = np.maximum(np.minimum(hi, block.m) - np.maximum(lo, 0), 0)
    steps = np.ceil(np.log2(live + 2)).astype(np.int64)
    work["comparisons"] += int(len(tests) * 2 * steps.sum())
    if len(hi):  # insertions up to the last probe, deletions up to the last expiry
        work["comparisons"] += int(len(tests) * max(1, int(live.max())).bit_length() * (min(int(hi.max()), block.m) + max(int(lo.max()), 0)))
    spans = [run_of(v, p, t) for v, p, t in zip(block.sorted, probes, tests)]
    work["leaves"] += sum(int(np.maximum(b - a, 0).sum()) for a, b in spans)
    return _answers(len(lo), _few(spans, tests, block.m), _sets_of(spans, block, tests, work), block, lo, hi)


METHODS = {
    "permutation": by_permutation,
    "permutation_bits": by_permutation_bits("direct"),
    "permutation_offsets": by_permutation_bits("offset"),
    "pairs": by_pairs,
    "bits": by_bits,
    "hash": by_hash,
    "packed_bits": by_packed("bits"),
    "packed_hash": by_packed("hash"),
    "chain": by_chain,
    "merge_tree": by_merge_tree,
    "btree": by_btree,
}


class MutableRun:
    """The open interval: tuples in arrival order, kept as sorted runs of doubling size."""

    def __init__(self):
        self.runs: list[tuple[np.ndarray, np.ndarray]] = []
        self.merges = 0

    def insert(self, values: np.ndarray, ids: np.ndarray) -> None:
        order = np.argsort(values, kind="stable")
        values, ids = values[order], ids[order]
        while self.runs and len(self.runs[-1][0]) <= len(values):
            v, i = self.runs.pop()
            values, ids = np.concatenate([v, values]), np.concatenate([i, ids])
            order = np.argsort(values, kind="stable")
            values, ids = values[order], ids[order]
            self.merges += len(values)
        self.runs.append((values, ids))

    def range(self, op: str, value: float) -> np.ndarray:
        out = []
        for v, i in self.runs:
            a, b = bounds(v, np.array([value]), op)
            out += [i[: a[0]], i[b[0] :]] if op == "!=" else [i[a[0] : b[0]]]
        return np.sort(np.concatenate(out)) if out else np.zeros(0, np.int64)

    def freeze(self) -> tuple[np.ndarray, np.ndarray]:
        v = np.concatenate([r[0] for r in self.runs]) if self.runs else np.zeros(0)
        i = np.concatenate([r[1] for r in self.runs]) if self.runs else np.zeros(0, np.int64)
        order = np.lexsort((i, v))
        self.runs = []
        return v[order], i[order]
