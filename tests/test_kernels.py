"""Worked examples, ties and edges, and every kernel method against a double loop."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from thetaweave.functions.kernels import COUNTERS, METHODS, Block, MutableRun, PackedTree, Wavelet, bounds, bracketed, offsets, pairs_of, permutation

R = {"power": np.array([900.0, 3000, 1200, 2800]), "cooling": np.array([2200.0, 1600, 3500, 4500])}
S = {"power": np.array([1000.0, 1800, 1300, 3300]), "cooling": np.array([1500.0, 2500, 4000, 5000])}


def work():
    return dict.fromkeys(COUNTERS, 0)


def perm1(x):
    return (permutation(np.argsort(x["power"]), np.argsort(x["cooling"])) + 1).tolist()


def test_worked_example_arrays():
    assert perm1(S) == [1, 3, 2, 4]
    assert perm1(R) == [4, 1, 2, 3]
    assert (offsets(np.sort(R["power"]), np.sort(S["power"])) + 1).tolist() == [1, 2, 4, 4]
    assert (offsets(np.sort(R["cooling"]), np.sort(S["cooling"])) + 1).tolist() == [2, 2, 3, 4]


def test_worked_example_probes():
    tests = [("cmp", "<"), ("cmp", ">")]
    block = Block(np.array([1, 2, 3, 4]), [(S["power"], np.ones(4, bool)), (S["cooling"], np.ones(4, bool))])
    all_, none = np.array([4]), np.array([0])
    _, hit = pairs_of(block, [np.array([1400.0]), np.array([3000.0])], tests, none, all_, work())
    assert block.ids[hit].tolist() == [2]
    back = Block(np.array([1, 2, 3, 4]), [(R["power"], np.ones(4, bool)), (R["cooling"], np.ones(4, bool))])
    _, hit = pairs_of(back, [np.array([2700.0]), np.array([2100.0])], [("cmp", ">"), ("cmp", "<")], none, all_, work())
    assert sorted(back.ids[hit].tolist()) == [1, 3]
    owner, hit = pairs_of(block, [R["power"], R["cooling"]], tests, np.zeros(4, int), np.full(4, 4), work())
    assert sorted(zip((owner + 1).tolist(), block.ids[hit].tolist())) == [(1, 1), (3, 2)]


def test_neighbour_offset_needs_the_refining_search():
    own, other = np.array([1600.0, 2200, 3500]), np.array([1500.0, 2500, 2900])
    off = offsets(own, other)
    assert off[1] == 1  # the neighbour below 3000 knows one smaller value only
    assert bracketed(own, off, other, np.array([3000.0]))[0] == 3


def test_bit_array_example():
    power, cooling = np.array([2100.0, 3300, 2900, 4100, 3600]), np.array([400.0, 450, 700, 800, 300])
    block = Block(np.arange(5), [(power, np.ones(5, bool)), (cooling, np.ones(5, bool))])
    n, s = METHODS["bits"](block, [np.array([3000.0]), np.array([500.0])], [("cmp", "<"), ("cmp", ">")], np.array([0]), np.array([5]), work())
    assert (n[0], s[0]) == (2, 5)  # places 1 and 4


def truth(p, v, test):
    if test[0] == "band":
        gap = abs(p - v)
        return gap <= test[1] if test[2] else gap < test[1]
    if math.isnan(p) or math.isnan(v):
        a, b = (1 if math.isnan(p) else 0), (1 if math.isnan(v) else 0)
    else:
        a, b = p, v
    return {"<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b, "=": a == b, "!=": a != b}[test[1]]


TESTS = [("cmp", o) for o in ("<", "<=", ">", ">=", "=", "!=")] + [("band", 1.0, False), ("band", 0.0, True), ("band", 0.3, True)]
VALUES = st.sampled_from([1.0, 1.0, 2.0, 2.0, 2.0, 3.0, 0.0, -0.0, 0.1, 0.2, 0.30000000000000004, float("nan")])


@settings(max_examples=60, deadline=None)
@given(st.data())
def test_every_method_against_a_double_loop(data):
    k = data.draw(st.integers(1, 3))
    tests = [data.draw(st.sampled_from(TESTS)) for _ in range(k)]
    m, n = data.draw(st.integers(0, 12)), data.draw(st.integers(0, 6))
    cols = [[data.draw(VALUES) for _ in range(m)] for _ in range(k)]
    valid = [[data.draw(st.booleans()) or data.draw(st.booleans()) for _ in range(m)] for _ in range(k)]
    probes = [[data.draw(VALUES) for _ in range(n)] for _ in range(k)]
    hi = [data.draw(st.integers(0, m)) for _ in range(n)]
    lo = [data.draw(st.integers(0, h)) for h in hi]
    block = Block(np.arange(m) * 10, [(np.array(c, float), np.array(v, bool)) for c, v in zip(cols, valid)])
    want = []
    for i in range(n):
        hit = [j * 10 for j in range(lo[i], hi[i]) if all(valid[f][j] and truth(probes[f][i], cols[f][j], tests[f]) for f in range(k))]
        want.append((len(hit), sum(hit)))
    a, b = block.head(np.array(lo, int)), block.head(np.array(hi, int))
    for name, method in METHODS.items():
        got = method(block, [np.array(p, float) for p in probes], tests, a, b, work())
        assert list(zip(got[0].tolist(), got[1].tolist())) == want, name


def test_long_heads_use_runs_of_every_size():
    rng = np.random.default_rng(2)
    m, n = 1500, 200
    f = [rng.integers(0, 40, m).astype(float) for _ in range(2)]
    p = [rng.integers(0, 40, n).astype(float) for _ in range(2)]
    hi, lo = rng.integers(0, m + 1, n), np.zeros(n, int)
    lo[::3] = hi[::3] // 2
    block = Block(np.arange(m), [(x, np.ones(m, bool)) for x in f])
    tests = [("cmp", ">"), ("band", 4.0, False)]
    hi[:40], lo[:40] = m, 0
    for name, method in METHODS.items():
        got = method(block, p, tests, lo, hi, work())
        for i in range(n):
            hit = np.flatnonzero((p[0][i] > f[0]) & (np.abs(p[1][i] - f[1]) < 4)).tolist()
            hit = [h for h in hit if lo[i] <= h < hi[i]]
            assert (got[0][i], got[1][i]) == (len(hit), sum(hit)), name


def test_counters_keep_the_bounds_of_the_methods():
    """A frozen probe costs two searches for each conjunct, the bits it sets and the bits it scans."""
    rng = np.random.default_rng(8)
    m, n = 4096, 50
    f, p = [rng.random(m) for _ in range(2)], [rng.random(n) for _ in range(2)]
    block = Block(np.arange(m), [(x, np.ones(m, bool)) for x in f])
    tests, lo, hi = [("cmp", ">"), ("cmp", "<")], np.zeros(n, int), np.full(n, m)
    spans = [((f[0] < p[0][:, None]).sum(), 0), ((f[1] > p[1][:, None]).sum(), 0)]
    w = work()
    METHODS["permutation_bits"](block, p, tests, lo, hi, w)
    assert (w["bits_set"], w["bits_scanned"]) == (spans[1][0], spans[0][0]) and w["comparisons"] <= n * 4 * 13
    o = work()
    METHODS["permutation_offsets"](block, p, tests, lo, hi, o)
    assert (o["bits_set"], o["bits_scanned"]) == (w["bits_set"], w["bits_scanned"])
    h = work()
    METHODS["hash"](block, p, tests, lo, hi, h)
    assert h["hashed"] == spans[0][0] + spans[1][0] and h["bits_set"] == 0
    b = work()
    METHODS["bits"](block, p, tests, lo, hi, b)
    assert b["bits_scanned"] == n * m


def test_wavelet_and_packed_tree():
    rng = np.random.default_rng(3)
    perm = rng.permutation(300)
    tree = Wavelet(perm, np.arange(300))
    a, b, top = np.array([0, 10, 50]), np.array([300, 200, 50]), np.array([300, 77, 10])
    n, s = tree.below(a, b, top)
    for i in range(3):
        hit = [j for j in range(a[i], b[i]) if perm[j] < top[i]]
        assert (n[i], s[i]) == (len(hit), sum(hit))
    v = np.sort(rng.integers(0, 500, 5000).astype(float))
    packed = PackedTree(v, 16)
    x = np.array([-1.0, 0.0, 77.0, 250.0, 499.0, 501.0])
    assert (packed.search(x, False, work()) == np.searchsorted(v, x, "left")).all()
    assert (packed.search(x, True, work()) == np.searchsorted(v, x, "right")).all()


def test_mutable_runs_stay_few_and_exact():
    run, seen = MutableRun(), []
    rng = np.random.default_rng(4)
    for i in range(200):
        v = rng.integers(0, 50, 5).astype(float)
        run.insert(v, np.arange(5) + 5 * i)
        seen += v.tolist()
        assert len(run.runs) <= 2 + math.ceil(math.log2(len(seen)))
    for op in ("<", ">=", "=", "!="):
        assert run.range(op, 20.0).tolist() == [j for j, v in enumerate(seen) if truth(20.0, v, ("cmp", op))]
    v, ids = run.freeze()
    assert (np.diff(v) >= 0).all() and sorted(ids.tolist()) == list(range(1000)) and not run.runs


@pytest.mark.parametrize("op", ["<", "<=", ">", ">=", "=", "!="])
def test_bounds_with_ties(op):
    v = np.array([1.0, 1, 2, 2, 2, 3])
    for p in (0.0, 1.0, 2.0, 2.5, 3.0, 4.0):
        a, b = (int(x[0]) for x in bounds(v, np.array([p]), op))
        hit = set(range(a, b)) if op != "!=" else set(range(6)) - set(range(a, b))
        assert hit == {j for j in range(6) if truth(p, v[j], ("cmp", op))}
