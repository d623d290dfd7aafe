"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The joins run at windows scaled to the table (10,000 by 1,000 tuples, 50,000 by 5,000, and 100,000 by 10,000 on
line items), each method over the same stream and with whole chunks of probes at once, so that the ratios
between methods can be set beside the published ones.
"""

from __future__ import annotations

import json
import os
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from thetaweave.operators import baselines
    from thetaweave.operators.two_tier import grid_block_join, two_tier_join
    from thetaweave.sources.tables import events, items
    from thetaweave.spec import CountWindow, JoinSpec, TierConfig
    from thetaweave.workloads import PARITY, Q1, Q3, QUERIES

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    ev = events(spark, SF_DIR)
    n = ev.count()
    w, mid, wide = CountWindow(10_000, 1_000), CountWindow(1_000, 100), CountWindow(50_000, 5_000)
    index = baselines.index_join
    by_net = JoinSpec.parse("net < net AND qty > qty")
    runs = {
        "warm_up": lambda: two_tier_join(ev, Q3, mid),
        "warm_up_sets": lambda: index("chain_index", ev, Q3, mid),
        "self_two_tier": lambda: two_tier_join(ev, Q3, w),
        "self_two_tier_divided": lambda: two_tier_join(ev, Q3, w, TierConfig(delta="divided", lanes=10)),
        "self_permutation_bits": lambda: index("permutation_bits", ev, Q3, w),
        "self_bit_arrays": lambda: index("bit_array", ev, Q3, w),
        "self_packed_bits": lambda: index("packed_tree_bits", ev, Q3, w),
        "mid_packed_hash": lambda: index("packed_tree_hash", ev, Q3, mid),
        "mid_hash_sets": lambda: index("hash_intersect", ev, Q3, mid),
        "mid_chain": lambda: index("chain_index", ev, Q3, mid),
        "self_merge_tree": lambda: index("partitioned_merge_tree", ev, Q3, w),
        "self_split_join": lambda: baselines.split_join(ev, Q3, w),
        "self_broadcast_loop": lambda: baselines.broadcast_loop_join(ev, Q3, w),
        "mid_two_tier": lambda: two_tier_join(ev, Q3, mid),
        "mid_grid": lambda: grid_block_join(ev, Q3, mid, TierConfig()),
        "wide_two_tier": lambda: two_tier_join(ev, Q3, wide),
        "wide_permutation_bits": lambda: index("permutation_bits", ev, Q3, wide),
        "wide_bit_arrays": lambda: index("bit_array", ev, Q3, wide),
        "wide_packed_bits": lambda: index("packed_tree_bits", ev, Q3, wide),
        "cross_two_tier": lambda: two_tier_join(ev, Q1, w, side=PARITY),
        "cross_packed_bits": lambda: index("packed_tree_bits", ev, Q1, w, side=PARITY),
        "equi_hash": lambda: QUERIES["hash_window_join"](spark, SF_DIR),
        "equi_two_tier": lambda: QUERIES["two_tier_equal"](spark, SF_DIR),
        "band_time": lambda: QUERIES["two_tier_band_time"](spark, SF_DIR),
        "product_items": lambda: two_tier_join(items(spark, SF_DIR), by_net, CountWindow(100_000, 10_000), side="side"),
    }
    try:
        from thetaweave.llm.queries import QUERIES as extra
    except ImportError:
        extra = {}
    runs |= {k: (lambda f=f: f(spark, SF_DIR)) for k, f in extra.items()}
    took: dict[str, float] = {}
    for name, make in runs.items():
        began = time.perf_counter()
        try:
            make().write.format("noop").mode("overwrite").save()
        except Exception as e:  # a bench line is due even if one query fails
            print(f"{name}: {e}"[:300], flush=True)
            continue
        took[name] = round(time.perf_counter() - began, 3)
    for name in ("warm_up", "warm_up_sets"):
        took.pop(name, None)
    ratio = lambda a, b: round(took[a] / took[b], 2) if a in took and b in took else None
    print(json.dumps({
        "metric": "total seconds of headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF_DIR.rsplit("sf", 1)[-1],
        "tuples_per_second": {k: round(n / took[k]) for k in took if k.startswith(("self_", "mid_", "cross_", "wide_"))},
        "two_tier_over": {k: ratio(k, f"{k.split('_')[0]}_two_tier") for k in took if k.startswith(("self_", "mid_", "cross_", "wide_")) and not k.endswith("_two_tier")},
    }))


if __name__ == "__main__":
    main()
