"""The joins on small random streams, plans, invariances and state."""

import random

import pytest
from pyspark.sql import functions as F

from tests.conftest import rows
from thetaweave.operators import baselines
from thetaweave.operators.blocks import assemble, build_blocks, catalog, evict
from thetaweave.operators.router import assign_arrival, fan_out
from thetaweave.operators.two_tier import grid_block_join, two_tier_join
from thetaweave.plans import planner
from thetaweave.sources.tables import events, scan
from thetaweave.spec import CountWindow, JoinSpec, TierConfig, TimeWindow

Q1, Q3 = JoinSpec.parse("v < v AND k > k"), JoinSpec.parse("v > v AND k < k")


def stream(spark, n, seed, holes=False):
    rnd = random.Random(seed)
    data = [(i, rnd.choice([None, float("nan"), 1.0, 2.0]) if holes and rnd.random() < 0.2 else float(rnd.randint(0, 9)), float(rnd.randint(0, 9)), rnd.randint(0, 3)) for i in range(n)]
    return data, spark.createDataFrame(data, "seq long, v double, k double, u long")


def less(a, b):
    """Spark's order: NaN is the greatest and equal to itself."""
    an, bn = a != a, b != b
    return (not an and bn) or (not an and not bn and a < b)


def brute(data, test, length, slide, side=None):
    out = {}
    seen = {0: [], 1: []}
    for p in data:
        s = 0 if side is None else side(p)
        if s is None:
            continue
        opp = seen[0] if side is None else seen[1 - s]
        n = len(opp)
        lo = max(0, (n // slide - (length // slide - 1)) * slide)
        hit = [b[0] for b in opp[lo:] if None not in (p[1], p[2], b[1], b[2]) and (test(p, b) if s == 0 else test(b, p))]
        out[p[0]] = (len(hit), sum(hit))
        seen[s].append(p)
    return out


def got(df):
    return {r.probe_id: (r.n_matches, r.match_sum) for r in df.collect()}


@pytest.mark.parametrize("holes", [False, True])
def test_self_and_cross_against_a_double_loop(spark, holes):
    data, df = stream(spark, 130, 5, holes)
    want = brute(data, lambda p, b: less(b[1], p[1]) and less(p[2], b[2]), 40, 10)
    for tiers in (TierConfig(), TierConfig(delta=5), TierConfig(delta="divided", lanes=2), TierConfig(method="bits"), TierConfig(split=3)):
        assert got(two_tier_join(df, Q3, CountWindow(40, 10), tiers)) == want
    assert got(grid_block_join(df, Q3, CountWindow(40, 10), TierConfig())) == want
    want = brute(data, lambda p, b: less(p[1], b[1]) and less(b[2], p[2]), 40, 10, lambda p: p[3] % 2)
    assert got(two_tier_join(df, Q1, CountWindow(40, 10), side=F.col("u") % 2)) == want


def test_baselines_agree(spark):
    _, df = stream(spark, 150, 6)
    w = CountWindow(60, 20)
    want = got(two_tier_join(df, Q3, w))
    for name in baselines.INDEX_METHODS:
        assert got(baselines.index_join(name, df, Q3, w)) == want, name
    assert got(baselines.split_join(df, Q3, w, lanes=3)) == want
    assert got(baselines.broadcast_loop_join(df, Q3, w)) == want
    assert got(baselines.broadcast_loop_join(df, Q3, w, limit=1)) == want
    eq = JoinSpec.parse("u = u AND v > v")
    assert got(baselines.hash_window_join(df, eq, w)) == got(two_tier_join(df, eq, w))


def test_empty_and_single_streams(spark):
    _, df = stream(spark, 1, 1)
    assert got(two_tier_join(df, Q3, CountWindow(10, 5))) == {0: (0, 0)}
    none = df.where("seq > 5")
    assert got(two_tier_join(none, Q3, CountWindow(10, 5))) == {}
    assert two_tier_join(none, Q3, CountWindow(10, 5), output="pairs").count() == 0


def test_tiers_are_disjoint_and_complete(spark, small_dir):
    ev = events(spark, small_dir)
    w = CountWindow(200, 20)
    tiers = two_tier_join(ev, Q3, w, output="tiers")
    summed = tiers.groupBy("probe_id").agg(F.sum("n_matches").alias("n_matches"), F.sum("match_sum").alias("match_sum"))
    assert got(summed) == got(two_tier_join(ev, Q3, w))
    pairs = two_tier_join(ev, Q3, w, output="pairs")
    assert pairs.count() == pairs.select("probe_id", "match_id").distinct().count() == summed.agg(F.sum("n_matches")).first()[0]


def test_partition_count_changes_nothing(spark, small_dir):
    ev = events(spark, small_dir)
    w = TimeWindow(86400, 3600)
    first = got(two_tier_join(ev, Q3, w))
    assert got(two_tier_join(ev.repartition(7), Q3, w, TierConfig(delta=1800))) == first
    assert got(two_tier_join(ev, Q3, w, TierConfig(split=4))) == first
    by_tier = lambda s: sorted(map(tuple, two_tier_join(ev, Q3, w, TierConfig(split=s), output="tiers").where("n_matches > 0").collect()))
    assert by_tier(1) == by_tier(3)


def test_plans_have_no_nested_loop_and_prune_columns(spark, small_dir):
    plan = two_tier_join(events(spark, small_dir), Q3, CountWindow(200, 20))._jdf.queryExecution().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan and "FlatMapCoGroupsInArrow" in plan
    one = scan(spark, small_dir, "lineitem", ["l_quantity"]).where("l_quantity > 10")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity" in one and "ReadSchema: struct<l_quantity" in one


def test_arrival_numbers_and_fan_out(spark):
    df = spark.createDataFrame([(i * 37 % 101, i % 3) for i in range(500)], "a int, b int").withColumn("c", F.monotonically_increasing_id())
    got_ = sorted((r.seq, r.a, r.b, r.c) for r in assign_arrival(df, ["a", "b", "c"]).collect())
    assert [g[0] for g in got_] == list(range(500)) and [g[1:] for g in got_] == sorted(g[1:] for g in got_)
    f = fan_out(df.withColumn("seq", F.col("c")), 4)
    assert f.where("role = 'probe'").count() == 2000 and f.where("role = 'insert'").count() == 500


def test_state_example(spark):
    """Window 1000, slide 200, four lanes, intervals of 50: after 250 arrivals five blocks, dealt round robin."""
    df = spark.range(250).select(F.col("id").alias("seq"), F.lit(1.0).alias("v"), F.lit(1.0).alias("k"))
    blocks = catalog(df, 50, "v", "k", 4)
    assert {lane: sorted(r.block_id for r in blocks.where(F.col("lane") == lane).collect()) for lane in range(4)} == {0: [0, 4], 1: [1], 2: [2], 3: [3]}
    more = catalog(spark.range(1000).select(F.col("id").alias("seq"), F.lit(1.0).alias("v"), F.lit(1.0).alias("k")), 50, "v", "k", 4)
    assert evict(more, 200).agg(F.min("block_id")).first()[0] == 4


def test_block_rows_and_envelopes(spark):
    _, df = stream(spark, 40, 9, holes=True)
    for b in build_blocks(df, 20, "v", "k", 2).collect():
        assert sorted(b.perm) == list(range(len(b.ids))) and b.n_rows == 20 and list(b.v2) == sorted(b.v2)
    parts = spark.createDataFrame([(b, p, f"{b}{p}") for b in range(3) for p in "wxyz" if (b, p) != (1, "y")], "block_id long, part string, data string")
    assert sorted(r.block_id for r in assemble(parts).collect()) == [0, 2]


def test_planner_and_specs():
    assert planner.choose(JoinSpec.parse("u = u AND v < v"), CountWindow(10**6, 10**5), 10**7).strategy == "hash"
    assert planner.choose(Q3, CountWindow(200, 20), 10**5).strategy == "grid" and planner.choose(Q3, CountWindow(1000, 100), 10**5).strategy == "two_tier"
    assert planner.choose(Q3, CountWindow(10**7, 10**6), 10**9).strategy == "two_tier"
    assert planner.pick_delta(10**7, 4, 10**6) == 2_500_000
    assert Q3.flip() == Q1
    for bad in ("v ~ v", "abs(v) < 1"):
        with pytest.raises(ValueError):
            JoinSpec.parse(bad)
    with pytest.raises(ValueError):
        TierConfig(delta=30).width(CountWindow(1000, 100))
    with pytest.raises(ValueError):
        CountWindow(1050, 100)
    assert rows is not None


def test_large_probes_are_broadcast_in_blocks(spark, small_dir):
    from thetaweave.operators.baselines import ROW_BYTES, broadcast_loop_join

    ev = spark.range(3000).selectExpr("id as seq", "cast(id * 37 % 23 as double) v")
    spec, window = JoinSpec.parse("v > v"), CountWindow(20, 5)
    out = broadcast_loop_join(ev, spec, window, limit=1024 * ROW_BYTES)
    assert out._jdf.queryExecution().optimizedPlan().toString().count("strategy=broadcast") == 3
    assert sorted(map(tuple, out.collect())) == sorted(map(tuple, broadcast_loop_join(ev, spec, window).collect()))
