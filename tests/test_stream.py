"""Streaming forms give the batch answer, however the stream is cut or delivered."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from thetaweave.operators.router import split_at_merge
from thetaweave.operators.two_tier import two_tier_join
from thetaweave.sources.tables import drain, events, replay, shared_folder
from thetaweave.spec import CountWindow, JoinSpec, TierConfig, TimeWindow
from thetaweave.streaming import stream
from thetaweave.workloads import ROCKS

Q3, W = JoinSpec.parse("v > v AND k < k"), CountWindow(200, 20)


@pytest.fixture(scope="module")
def ev(spark, small_dir):
    return events(spark, small_dir).select("seq", "ts", "v", "k", "et").where("seq < 600")


@pytest.fixture(scope="module")
def want(ev):
    return sorted(map(tuple, two_tier_join(ev, Q3, W).collect()))


@pytest.mark.parametrize("files", [1, 4])
def test_micro_batches(ev, want, files):
    assert sorted(map(tuple, stream.two_tier_batches(replay(ev, "seq", files), Q3, W).drop("queued").collect())) == want


def test_micro_batches_with_tuples_delivered_twice(spark, ev, want):
    path = shared_folder(spark)
    for part in (ev.where("seq < 250"), ev.where("seq between 200 and 420"), ev.where("seq >= 400")):
        part.coalesce(1).write.mode("append").parquet(path)
    source = spark.readStream.schema(ev.schema).option("maxFilesPerTrigger", 1).parquet(path)
    assert sorted(map(tuple, stream.two_tier_batches(source, Q3, W).drop("queued").collect())) == want


@pytest.mark.parametrize("lanes", [1, 3])
def test_lane_state(spark, ev, want, lanes):
    spark.conf.set(*ROCKS)
    try:
        rows = drain(stream.two_tier_stream(replay(ev, "seq", 3), Q3, W, TierConfig(lanes=lanes)))
    finally:
        spark.conf.unset(ROCKS[0])
    summed = rows.groupBy("probe_id").agg(F.sum("n"), F.sum("s"))
    assert sorted(map(tuple, summed.collect())) == want
    assert rows.select("lane").distinct().count() == lanes


def test_queue_at_a_merge(ev):
    cut = split_at_merge(ev.withColumn("b", F.floor(F.col("seq") / 50)), 20, "b")
    first = {r.seq: (r.piece, r.queued) for r in cut.where("b = 0").collect()}
    assert first[19] == (0, False) and first[20] == (1, True) and first[49] == (2, True)


def test_native_join_needs_an_equality(ev):
    """A theta join of two streams is refused; the lane key makes it legal."""
    s = replay(ev, "seq", 1)
    theta = s.alias("a").join(s.alias("b"), F.expr("a.v < b.v"))
    with pytest.raises(Exception, match="(?i)equality"):
        drain(theta.select("a.seq"))
    assert stream.native_lane_join(s, Q3, "CASE WHEN et = 'view' THEN 0 WHEN et = 'click' THEN 1 END", 3600).isStreaming


class Held(dict):
    """State of one lane, in memory."""

    def __init__(self):
        self.value = None

    getMapState = getValueState = lambda self, *_: self
    containsKey, getValue, removeKey = dict.__contains__, dict.__getitem__, dict.__delitem__
    updateValue, keys = dict.__setitem__, lambda self: list(dict.keys(self))
    exists, get = lambda self: self.value is not None, lambda self: self.value
    update = lambda self, value: setattr(self, "value", value)


def through_lanes(plan, lanes, batches):
    """Answers of all lanes by probe, and the states they end with."""
    states, out = [], []
    for i in range(lanes):
        held = Held()
        lane = stream.lane_processor(plan, lanes)
        lane.init(held)
        out += [x for b in batches for x in lane.handleInputRows((i,), [b], None)]
        states.append(held)
    return pd.concat(out).groupby("probe_id")[["n", "s"]].sum(), states


def test_blocks_before_the_window_leave_the_state():
    plan = stream.Plan(JoinSpec.parse("v > v"), CountWindow(100, 10), TierConfig(), False)
    batches = [pd.DataFrame({"lane": 0, "seq": seq, "side": 0, "t": 0, "f0": seq.astype(float)}) for seq in (np.arange(lo, lo + 50) for lo in range(0, 1000, 50))]
    got, (held,) = through_lanes(plan, 1, batches)
    seq = np.arange(1000)
    assert (got.n.to_numpy() == seq - np.maximum((seq // 10 - 9) * 10, 0)).all()
    assert sorted(held) == [(0, b) for b in range((1000 // 10 - 9), 100)]
    assert all(stream.Interval.unpack(held[k][0]).frozen for k in held)


@pytest.mark.parametrize("window, delta", [(CountWindow(60, 20), 10), (TimeWindow(60, 20), 20), (TimeWindow(40, 20), 10)])
@pytest.mark.parametrize("two", [False, True])
def test_lanes_against_a_double_loop(window, delta, two):
    rng = np.random.default_rng(6)
    n = 500
    rows = pd.DataFrame({"seq": np.arange(n), "side": rng.integers(0, 2, n) if two else 0, "t": np.sort(rng.integers(0, 200, n)) * 1_000_000, "f0": rng.integers(0, 9, n).astype(float), "f1": rng.integers(0, 9, n).astype(float)})
    rows.loc[rng.random(n) < 0.05, "f1"] = np.nan
    spec = JoinSpec.parse("a < b AND b >= a")  # crossed fields
    plan = stream.Plan(spec, window, TierConfig(delta=delta), two)
    cuts = [0, 7, 8, 130, 131, 333, n]
    batches = [rows.iloc[a:b].assign(lane=0) for a, b in zip(cuts, cuts[1:])]
    batches.insert(3, batches[2])  # delivered again
    got, states = through_lanes(plan, 3, batches)
    timed = isinstance(window, TimeWindow)
    for i in range(0, n, 7):
        p = rows.iloc[i]
        seen = rows[(rows.seq < i) & ((rows.side != p.side) if two else True)]
        if timed:
            seen = seen[seen.t // (window.slide * 1_000_000) >= p.t // (window.slide * 1_000_000) - (window.length // window.slide - 1)]
        else:
            seen = seen.iloc[max(0, (len(seen) // window.slide - (window.length // window.slide - 1)) * window.slide) :]
        first = not two or p.side == 0
        hit = seen[(p.f0 < seen.f1) & (p.f1 >= seen.f0)] if first else seen[(seen.f0 < p.f1) & (seen.f1 >= p.f0)]
        assert (got.n[i], got.s[i]) == (len(hit), hit.seq.sum()), i
    live = (window.length // delta + 1) * (2 if two else 1)
    assert sum(map(len, states)) <= live


def test_stored_slides_go_and_the_queue_waits(spark, ev, tmp_path):
    """After many windows only live slides are in the store; tuples behind a merge of their batch are queued."""
    root = f"file://{tmp_path}"
    small = CountWindow(100, 20)
    got = stream.two_tier_batches(replay(ev, "seq", 6), Q3, small, TierConfig(delta=10), root=root)
    assert sorted(map(tuple, got.drop("queued").collect())) == sorted(map(tuple, two_tier_join(ev, Q3, small).collect()))
    kept = {int(p.name.split("=")[1]) for p in tmp_path.glob("store/batch_id=*/side=0/slide=*")}
    assert kept == set(range(500 // 20 - 4, 600 // 20))  # the last batch began after 500 tuples
    assert not list(tmp_path.glob("arrived/batch_id=*")) and len(list(tmp_path.glob("seen/batch_id=*"))) == 2
    assert {r.probe_id for r in got.where("queued").collect()} == {i for i in range(600) if i % 100 >= 10}


def test_micro_batches_of_two_sides_and_of_time(spark, ev):
    two = "CASE WHEN et = 'view' THEN 0 WHEN et = 'click' THEN 1 END"
    for window, side in ((W, two), (TimeWindow(3600 * 6, 3600), two), (TimeWindow(3600 * 6, 3600), None)):
        want = sorted(map(tuple, two_tier_join(ev, Q3, window, side=side).collect()))
        assert sorted(map(tuple, stream.two_tier_batches(replay(ev, "seq", 3), Q3, window, side=side).drop("queued").collect())) == want


def test_a_batch_that_is_run_again_gives_the_same_answers(spark, ev, tmp_path):
    root, small = f"file://{tmp_path}", CountWindow(100, 20)
    put = stream.batch_step(spark, stream.Plan(Q3, small, TierConfig(), False), None, root)
    for i in range(4):
        part = ev.where(f"seq div 150 = {i}")
        put(part, i)
        if i in (1, 3):  # it failed after its work was done, and runs once more
            put(part, i)
    got = spark.read.parquet(f"{root}/results").select("probe_id", "n_matches", "match_sum")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, two_tier_join(ev, Q3, small).collect()))
