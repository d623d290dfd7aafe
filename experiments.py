"""The experiments, one by one: python experiments.py [--sf DIR] [--cpus N] NAME... | all

Each prints its rows as JSON lines.  Times are wall-clock seconds of one run after a warm-up, with
results thrown away; modelled measures come from the queries of thetaweave.workloads.
"""

from __future__ import annotations

import argparse
import json

import numpy as np

from thetaweave.operators import baselines
from thetaweave.operators.two_tier import grid_block_join, two_tier_join
from thetaweave.plans import measures
from thetaweave.sources.tables import events, synthetic
from thetaweave.spec import DAY, HOUR, CountWindow, JoinSpec, TierConfig, TimeWindow
from thetaweave.workloads import PARITY, Q1, Q2, Q3, QUERIES

EXPERIMENTS = {}
EQUAL = JoinSpec.parse("k = k")


def experiment(f):
    EXPERIMENTS[f.__name__] = f
    return f


def seconds(df) -> float:
    return round(measures.timed(lambda: df.write.format("noop").mode("overwrite").save())[0], 3)


def compare(ev, ways: dict, **tags):
    n = ev.count()
    for name, make in ways.items():
        s = seconds(make())
        yield tags | {"method": name, "seconds": s, "tuples_per_second": round(n / s)}


@experiment
def index_designs(spark, sf):
    """Two-tier against bit arrays, id sets and packed trees: self, band and cross joins."""
    ev = events(spark, sf)
    for length in (600, 800, 1000):
        w = CountWindow(length, length // 10)
        yield from compare(ev, {"two_tier": lambda: two_tier_join(ev, Q3, w)} | {m: (lambda m=m: baselines.index_join(m, ev, Q3, w)) for m in ("bit_array", "hash_intersect", "packed_tree_bits", "packed_tree_hash")}, join="self", window=length)
    w = TimeWindow(7 * DAY, DAY)
    yield from compare(ev, {"two_tier": lambda: two_tier_join(ev, Q2, w), "bit_array": lambda: baselines.index_join("bit_array", ev, Q2, w)}, join="band", window="7 d")
    for length in (1000, 2000):
        w = CountWindow(length, length // 10)
        yield from compare(ev, {"two_tier": lambda: two_tier_join(ev, Q1, w, side=PARITY), "packed_tree_bits": lambda: baselines.index_join("packed_tree_bits", ev, Q1, w, side=PARITY)}, join="cross", window=length)


@experiment
def divided_freeze(spark, sf):
    """The whole slide as one block against a tenth of it."""
    ev = events(spark, sf)
    w = CountWindow(3000, 300)
    yield from compare(ev, {"whole": lambda: two_tier_join(ev, Q1, w, side=PARITY), "divided": lambda: two_tier_join(ev, Q1, w, TierConfig(delta="divided", lanes=10), side=PARITY)}, window=3000)


@experiment
def chain_index(spark, sf):
    ev = events(spark, sf)
    for length in (500, 1000, 2000):
        w = CountWindow(length, length // 10)
        yield from compare(ev, {"two_tier": lambda: two_tier_join(ev, Q3, w), "chain": lambda: baselines.index_join("chain_index", ev, Q3, w)}, window=length)


@experiment
def nested_loops(spark, sf):
    """Split join and broadcast loop fall behind as windows grow."""
    ev = events(spark, sf)
    for length in (1000, 5000, 20000):
        w = CountWindow(length, length // 10)
        yield from compare(ev, {"two_tier": lambda: two_tier_join(ev, Q3, w), "split_join": lambda: baselines.split_join(ev, Q3, w), "broadcast_loop": lambda: baselines.broadcast_loop_join(ev, Q3, w), "block_equi_join": lambda: grid_block_join(ev, Q3, w, TierConfig())}, window=length)


@experiment
def batch_methods(spark, sf):
    for name in ("ie_join_batch", "ie_join_packed_tree", "nested_loop_batch"):
        yield {"method": name, "seconds": seconds(QUERIES[name](spark, sf))}


@experiment
def insertion(spark, sf):
    v = np.random.default_rng(1).random(2_000_000)
    for window in (100_000, 300_000, 500_000):
        for kind in ("btree", "two_tier", "merge_tree"):
            yield measures.insertion_cost(v, window, window // 10, kind, window // 10)


@experiment
def memory(spark, sf):
    for name in ("memory_model_mutable", "memory_model_immutable", "memory_model_merge_tree"):
        yield {"model": name, "bytes": QUERIES[name](spark, sf).agg({"bytes": "sum"}).first()[0]}


@experiment
def match_rate(spark, sf):
    for overlap in (0.25, 0.5, 0.75, 1.0):
        df = synthetic(spark, 100_000, overlap)
        out = two_tier_join(df, JoinSpec.parse("x < x AND y > y"), CountWindow(5000, 500), side="side")
        s, total = measures.timed(lambda: out.agg({"n_matches": "sum"}).first()[0])
        yield {"overlap": overlap, "matches": total, "seconds": round(s, 3), "tuples_per_second": round(100_000 / s)}


@experiment
def lanes(spark, sf):
    ev = events(spark, sf)
    for n in (1, 5, 10, 20):
        yield from compare(ev, {"two_tier": lambda: two_tier_join(ev, Q3, CountWindow(10_000, 1_000), TierConfig(delta="divided", lanes=n))}, lanes=n)


def rows_of(name):
    def run(spark, sf):
        """Rows of a modelled measure."""
        yield from (r.asDict() for r in QUERIES[name](spark, sf).collect())

    return run


for _name in ("and_stage_unsafe_correctness", "and_stage_keyed_correctness", "state_lag_round_robin", "state_lag_cache", "latency_cdf_modelled", "tier_share_sweep", "insertion_cost_model"):
    EXPERIMENTS[_name] = rows_of(_name)


@experiment
def merge(spark, sf):
    v = np.random.default_rng(2).random(1_000_000)
    yield from measures.merge_cost(v, v[::-1].copy(), [60_000, 70_000, 80_000, 90_000, 100_000])


@experiment
def tier_shares(spark, sf):
    ev = events(spark, sf)
    for share in (10, 20, 50):
        w = CountWindow(10_000, 100 * share)
        yield from compare(ev, {"two_tier": lambda: two_tier_join(ev, Q3, w)}, open_share=share)


@experiment
def merge_intervals(spark, sf):
    ev = events(spark, sf)
    for hours in (1, 6, 24):
        yield from compare(ev, {"two_tier": lambda: two_tier_join(ev, Q2, TimeWindow(7 * DAY, DAY), TierConfig(delta=hours * HOUR))}, hours=hours)


@experiment
def equality(spark, sf):
    ev = events(spark, sf)
    for length in (1000, 10_000):
        w = CountWindow(length, length // 10)
        yield from compare(ev, {"hash_join": lambda: baselines.hash_window_join(ev, EQUAL, w, side=PARITY), "two_tier": lambda: two_tier_join(ev, EQUAL, w, side=PARITY)}, window=length)


def main() -> None:
    from pyspark.sql import SparkSession

    args = argparse.ArgumentParser(description=__doc__)
    args.add_argument("names", nargs="*", default=["all"], help=", ".join(EXPERIMENTS))
    args.add_argument("--sf", default="/root/testdata/sf0.1")
    args.add_argument("--cpus", default="8")
    a = args.parse_args()
    spark = SparkSession.builder.master(f"local[{a.cpus}]").config("spark.sql.shuffle.partitions", a.cpus).config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    seconds(two_tier_join(events(spark, a.sf), Q3, CountWindow(1000, 100)))
    for name in EXPERIMENTS if a.names == ["all"] else a.names:
        for row in EXPERIMENTS[name](spark, a.sf):
            print(json.dumps({"experiment": name} | row), flush=True)


if __name__ == "__main__":
    main()
