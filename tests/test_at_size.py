"""What larger tables need of the joins: no quadratic plans, few copies, whole answers."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.conftest import rows
from tests.test_join import Q1, Q3, brute, got, less, stream
from thetaweave.operators import baselines, relational, two_tier
from thetaweave.functions.kernels import COUNTERS, METHODS, Block, PackedTree, band_bounds
from thetaweave.operators.router import STAMPED, stamped_streams
from thetaweave.operators.two_tier import blocks_together, directions, two_tier_join, visit
from thetaweave.sources.tables import drain, replay
from thetaweave.spec import CountWindow, JoinSpec, TierConfig, TimeWindow
from thetaweave.streaming.stream import hash_equi_stream, native_lane_join, two_tier_batches
from thetaweave.workloads import QUERIES


def test_broadcast_probes_meet_their_slides_alone(spark):
    data, df = stream(spark, 140, 9, True)
    w = CountWindow(40, 10)
    out = baselines.broadcast_loop_join(df, Q3, w)
    assert "NestedLoop" not in out._jdf.queryExecution().toString()
    assert got(out) == brute(data, lambda p, b: less(b[1], p[1]) and less(p[2], b[2]), 40, 10)
    cross = baselines.broadcast_loop_join(df, Q1, w, side=F.col("u") % 2, limit=1)
    assert got(cross) == brute(data, lambda p, b: less(p[1], b[1]) and less(b[2], p[2]), 40, 10, lambda p: p[3] % 2)
    timed = df.withColumn("ts", F.timestamp_seconds(F.col("seq") * 7))
    assert got(baselines.broadcast_loop_join(timed, Q3, TimeWindow(60, 20))) == got(two_tier_join(timed, Q3, TimeWindow(60, 20)))


def test_batch_joins_work_on_classes_of_equal_operands(spark):
    """Forty copies of each pair of operands cost no more visits or pairs than one."""
    rnd = random.Random(3)
    kinds = [(rnd.choice([None, float("nan"), 1.0, 2.0, 3.0, -0.0, 0.0]), float(rnd.randint(0, 4))) for _ in range(20)]
    data = [(i, *kinds[i % 20]) for i in range(800)]
    df = spark.createDataFrame(data, "id long, price double, size double")
    spec = JoinSpec.parse("price < price AND size > size")
    want = {}
    for i, p, s in data:
        hit = [j for j, q, t in data if None not in (p, q) and less(p, q) and s > t]
        want[i] = (len(hit), sum(hit))
    assert got(baselines.nested_loop_join(df, df, spec)) == want
    for method in ("permutation", "permutation_bits", "packed_bits", "chain"):
        assert got(baselines.ie_join(df, df, spec, block_rows=8, method=method)) == want, method
    assert got(baselines.ie_join(df, df, JoinSpec.parse("id < id"), block_rows=300)) == {i: (799 - i, sum(range(i + 1, 800))) for i in range(800)}
    stored = baselines._classes(df, ["price", "size"])
    assert stored.count() <= 20 and stored.agg(F.sum("members"), F.sum("id_sum")).first()[:] == (800, sum(range(800)))


def test_lots_wait_as_batches_of_their_own(spark, tmp_path):
    """A micro-batch of several lots gives the answers, and the queues, of one batch for each lot, cut inside a lot or not."""
    _, df = stream(spark, 400, 12)
    w = CountWindow(40, 10)
    alone = sorted(map(tuple, two_tier_batches(replay(df, "seq", 16), Q3, w).collect()))
    for files in (2, 3):
        root = f"file://{tmp_path}/{files}"
        assert sorted(map(tuple, two_tier_batches(replay(df, "seq", files), Q3, w, lot=25, root=root).collect())) == alone
    assert len(list(tmp_path.glob("2/results/batch_id=*"))) == 2
    with pytest.raises(ValueError):
        two_tier_batches(replay(df, "seq", 1), Q3, w, lot=25, side="u % 2")


def test_native_stream_joins_meet_near_slots_alone(spark):
    df = spark.range(300).selectExpr("id as seq", "timestamp_micros(1700000000000000 + id * 3333333) as ts", "cast(id * 37 % 23 as double) v", "cast(id * 11 % 7 as double) k", "id % 2 as u")
    for out, test in ((native_lane_join(replay(df, "seq", 1), Q1, "u", 50), "l.v < r.v and l.k > r.k"), (hash_equi_stream(replay(df, "seq", 1), "k", "k", "u", 50), "l.k = r.k")):
        assert "slot" in out._jdf.queryExecution().analyzed().toString()
        df.createOrReplaceTempView("native")
        want = spark.sql(f"select l.seq, r.seq from native l join native r on l.u = 0 and r.u = 1 and abs(unix_micros(l.ts) - unix_micros(r.ts)) <= 50000000 and {test}")
        assert sorted(map(tuple, drain(out).collect())) == sorted(map(tuple, want.collect()))


def test_latest_greater_is_linear_and_exact(spark):
    rnd = random.Random(4)
    data = [(i, rnd.choice([None, float("nan"), *map(float, range(6))]), rnd.choice([None, 0, 1]), rnd.choice(["purchase", "view", None])) for i in range(300)]
    df = spark.createDataFrame(data, "seq long, v double, u long, et string")
    want = []
    for i, v, u, et in data:
        if et == "purchase" and None not in (v, u):
            want += [(i, j) for j, w, x, _ in reversed(data[:i]) if x == u and w is not None and less(v, w)][:2]
    out = relational.latest_greater(df, "u", "v", 2, "et = 'purchase'")
    assert "Join" not in out._jdf.queryExecution().toString()
    assert sorted(map(tuple, out.collect())) == sorted(want)


def test_models_follow_the_events_that_are_read(spark, tmp_path):
    """Half of the events give other windows and fewer matches: nothing is made up."""
    source = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    source.where("event_id < 500").write.parquet(f"{tmp_path}/events.parquet")
    for name in ("insertion_cost_model", "synthetic_match_rate", "synthetic_match_rate_wide"):
        whole, half = (QUERIES[name](spark, d) for d in ("/root/testdata/sf0.001", str(tmp_path)))
        assert half.inputFiles() and rows(half.toPandas()) != rows(whole.toPandas()), name


def test_small_blocks_are_read_in_groups(spark):
    """A probe is copied to groups of blocks, not to each block, and answers, tiers and methods stay as they are."""
    data, df = stream(spark, 300, 13, True)
    df = df.withColumn("ts", F.timestamp_seconds(F.col("seq") * 7))
    w = CountWindow(40, 10)
    want = brute(data, lambda p, b: less(b[1], p[1]) and less(p[2], b[2]), 40, 10)
    for method in METHODS:
        for split in (1, 3):
            for p, b, s in directions(df, Q3, w, TierConfig(delta=2, split=split)):
                one, many = (visit(p, b, s, method, "counts", split, span=n) for n in (1, 7))
                per = lambda x: sorted(map(tuple, x.groupBy("probe_id", "tier").agg(F.sum("n"), F.sum("s")).collect()))
                assert per(many) == per(one), (method, split)
        if method != "permutation":
            continue
        timed = TimeWindow(140, 70)
        assert got(two_tier_join(df, Q3, timed, TierConfig(delta=7))) == {p: x for p, x in got(two_tier_join(df, Q3, timed, TierConfig(delta=7, tasks=2))).items()}
    tiers = TierConfig(delta="divided", lanes=5)
    assert got(two_tier_join(df, Q3, w, tiers)) == want
    p, b, s = directions(df, Q3, w, tiers)[0]
    span = blocks_together(df, w, tiers)
    assert span * 2 >= 8192 and visit(p, b, s, "permutation", "counts", span=span).count() < 2 * 300 + 20 < visit(p, b, s, "permutation", "counts").count()


def test_sides_are_stamped_once(spark):
    data, df = stream(spark, 130, 14, True)
    both = stamped_streams(df, F.col("u") % 2)
    for n in (20, 40):
        want = brute(data, lambda p, b: less(p[1], b[1]) and less(b[2], p[2]), n, 10, lambda p: p[3] % 2)
        assert got(two_tier_join(both, Q1, CountWindow(n, 10), side=STAMPED)) == want


def test_id_sets_and_packed_bits_cost_what_the_ranges_hold():
    """A narrow band over a large block scans no more bits than its ranges have places."""
    rng = np.random.default_rng(5)
    f, p = [rng.random(20_000) for _ in range(2)], [rng.random(200) for _ in range(2)]
    block = Block(np.arange(20_000), [(x, np.ones(20_000, bool)) for x in f])
    tests, lo, hi = [("band", 0.01, False)] * 2, np.zeros(200, int), np.full(200, 20_000)
    w = dict.fromkeys(COUNTERS, 0)
    n, s = METHODS["packed_bits"](block, p, tests, lo, hi, w)
    for name in ("bits", "hash", "chain", "packed_hash"):
        assert all((x == y).all() for x, y in zip(METHODS[name](block, p, tests, lo, hi, dict.fromkeys(COUNTERS, 0)), (n, s))), name
    assert n.sum() and w["bits_set"] + w["bits_scanned"] < 200 * 2 * 450


def test_packed_bits_of_wide_ranges_cost_what_the_levels_hold():
    """However many places the ranges of a probe have, it reads a few bits of each level, and of the open interval the last ones."""
    rng = np.random.default_rng(6)
    m, n = 6000, 2000
    f, p = [np.round(rng.random(m), 2) for _ in range(2)], [np.round(rng.random(n), 2) for _ in range(2)]
    f[0][:50], p[0][:50] = np.nan, np.nan
    block = Block(np.arange(m) + 10**9, [(x, np.ones(m, bool)) for x in f])
    lo, hi = np.zeros(n, int), np.full(n, m)
    hi[::2], lo[::10] = rng.integers(0, m, n // 2), rng.integers(0, m, n // 10)
    for tests in ([("band", 0.3, False), ("band", 0.2, True)], [("cmp", ">="), ("band", 0.3, False)]):
        w = dict.fromkeys(COUNTERS, 0)
        n_, s_ = METHODS["packed_bits"](block, p, tests, lo, hi, w)
        for name in ("bits", "pairs", "permutation"):
            assert all((x == y).all() for x, y in zip(METHODS[name](block, p, tests, lo, hi, dict.fromkeys(COUNTERS, 0)), (n_, s_))), name
        assert n_.sum() and w["bits_set"] + w["bits_scanned"] < 200 * n


def test_equal_values_enter_a_band_together(monkeypatch):
    """Neither a border that many values lie on nor rounding costs a step for each of them."""
    steps = []
    absolute = np.abs
    v, p = np.repeat(np.arange(0.0, 5.0, 0.1), 1000), np.arange(0.0, 5.0, 0.1)
    want = {closed: [(absolute(x - v) <= 0.3 if closed else absolute(x - v) < 0.3).nonzero()[0] for x in p] for closed in (False, True)}
    monkeypatch.setattr(np, "abs", lambda x: steps.append(1) or absolute(x))
    for closed in (False, True):
        for a, b in (band_bounds(v, p, 0.3, closed), PackedTree(v).run(p, ("band", 0.3, closed), dict.fromkeys(COUNTERS, 0))):
            assert [(x, y) for x, y in zip(a, b)] == [(h[0], h[-1] + 1) for h in want[closed]]
    assert len(steps) < 50


def test_chunks_of_a_large_group_lose_no_probe(spark, monkeypatch):
    data, df = stream(spark, 300, 15, True)
    monkeypatch.setattr(two_tier, "PROBE_CHUNK", 32)
    df = df.withColumn("ts", F.timestamp_seconds(F.col("seq") * 7 % 700))  # copies of times: arrival doesn't follow them
    w = TimeWindow(210, 70)
    want = {}
    for i, v, k, _ in data:
        hit = [j for j, x, y, _ in data[:i] if 0 <= i * 7 % 700 // 70 - j * 7 % 700 // 70 <= 2 and None not in (v, k, x, y) and less(x, v) and less(k, y)]
        # a slide that begins later than the probe's own isn't live for it
        want[i] = (len(hit), sum(hit))
    for method in ("packed_bits", "permutation"):
        p, b, s = directions(df, Q3, w, TierConfig(method=method))[0]
        seen = visit(p, b, s, method, "counts").groupBy("probe_id").agg(F.sum("n").alias("n_matches"), F.sum("s").alias("match_sum"))
        assert got(seen) == want == got(two_tier_join(df, Q3, w, TierConfig(method=method))), method
