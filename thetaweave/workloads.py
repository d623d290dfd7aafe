"""Workloads of the streaming join over the given tables, each with its DuckDB twin.

Windows are in the proportion of ten slides to a window.  Joins return one row for each probe
(matches and the sum of matched ids) unless their answers are small enough for pairs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from thetaweave.functions.helpers import date_parts, in_band, json_field, pair_table, range_count, rank_map, slide_of
from thetaweave.operators import baselines, bitmaps, blocks, relational
from thetaweave.operators.router import STAMPED, assign_arrival, fan_out, live_range, placement, split_at_merge, stamped_streams
from thetaweave.operators.two_tier import grid_block_join, per_window, two_tier_join
from thetaweave.plans import measures, planner, state
from thetaweave.sources.tables import drain, events, items, orders, replay, scan
from thetaweave.spec import DAY, HOUR, MINUTE, CountWindow, JoinSpec, StatePolicy, TierConfig, TimeWindow
from thetaweave.streaming import stream

Q1 = JoinSpec.parse("v < v AND k > k")
Q2 = JoinSpec.parse("abs(v - v) < 0.5 AND abs(k - k) < 3")
Q3 = JoinSpec.parse("v > v AND k < k")
Q3K = JoinSpec.parse("v > v AND k < k AND u = u")
W = CountWindow(1000, 100)
HOURLY = TimeWindow(HOUR, 10 * MINUTE)
WEEKLY = TimeWindow(7 * DAY, DAY)
DELTA = 100
PARITY = "u % 2"  # sides as SQL expressions: columns can't be made before a session is
VIEWS = "CASE WHEN et = 'view' THEN 0 WHEN et = 'click' THEN 1 END"

# ---- SQL pieces --------------------------------------------------------------------------

EV = "ev AS (SELECT event_id AS seq, ts, value AS v, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k, event_type AS et, user_id AS u FROM events)"
LI = """li AS (SELECT row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1 AS seq, l_shipdate AS ts,
  CAST(l_quantity AS DOUBLE) AS qty, CAST(l_extendedprice * (1 - l_discount) AS DOUBLE) AS net, l_suppkey % 2 AS side FROM lineitem)"""


def live(length: int, slide: int, p: str = "p.seq", b: str = "b.seq") -> str:
    return f"{b} < {p} AND {b} >= greatest(0, ({p} // {slide} - ({length // slide} - 1)) * {slide})"


def timely(window: TimeWindow) -> str:
    at = lambda x: f"epoch_us({x}.ts) // {window.slide * 1_000_000}"
    return f"b.seq < p.seq AND {at('b')} >= {at('p')} - {window.length // window.slide - 1}"


def per_probe(pairs: str, ids: str = "SELECT seq FROM ev", head: str = EV) -> str:
    return f"WITH {head}, j AS ({pairs}) SELECT i.seq AS probe_id, CAST(count(m) AS BIGINT) AS n_matches, CAST(coalesce(sum(m), 0) AS BIGINT) AS match_sum FROM ({ids}) i LEFT JOIN j ON j.p = i.seq GROUP BY 1"


def self_sql(test: str, window: str, frm: str = "ev") -> str:
    return f"SELECT p.seq AS p, b.seq AS m FROM {frm} p JOIN {frm} b ON {window} AND {test}"


def sided(side: str, frm: str = "ev") -> str:
    before = "OVER (ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"
    return f"""s0 AS (SELECT *, {side} AS sd FROM {frm}), s1 AS (SELECT * FROM s0 WHERE sd IS NOT NULL),
s2 AS (SELECT *, coalesce(sum(CASE WHEN sd = 0 THEN 1 ELSE 0 END) {before}, 0) AS c0, coalesce(sum(CASE WHEN sd = 1 THEN 1 ELSE 0 END) {before}, 0) AS c1 FROM s1),
two AS (SELECT *, CAST(CASE WHEN sd = 0 THEN c0 ELSE c1 END AS BIGINT) AS own, CAST(CASE WHEN sd = 0 THEN c1 ELSE c0 END AS BIGINT) AS n FROM s2)"""


def cross_sql(test_left: str, test_right: str, window: str, side: str, head: str = EV, frm: str = "ev") -> str:
    pairs = f"SELECT p.seq AS p, b.seq AS m FROM two p JOIN two b ON p.sd = 0 AND b.sd = 1 AND {window} AND {test_left} UNION ALL SELECT p.seq AS p, b.seq AS m FROM two p JOIN two b ON p.sd = 1 AND b.sd = 0 AND {window} AND {test_right}"
    return per_probe(pairs, "SELECT seq FROM two", f"{head}, {sided(side, frm)}")


T_Q3, T_Q1, T_Q1R = "p.v > b.v AND p.k < b.k", "p.v < b.v AND p.k > b.k", "p.v > b.v AND p.k < b.k"
T_Q2 = "abs(p.v - b.v) < 0.5 AND abs(p.k - b.k) < 3"
T_Q3K = "p.v > b.v AND p.k < b.k AND p.u = b.u"
COUNTED = "b.own < p.n AND b.own >= greatest(0, (p.n // {s} - ({l} // {s} - 1)) * {s})"
SIDE_ET = "CASE WHEN et = 'view' THEN 0 WHEN et = 'click' THEN 1 END"
W3_SQL = per_probe(self_sql(T_Q3, live(1000, 100)))
W1C_SQL = cross_sql(T_Q1, T_Q1R, COUNTED.format(s=100, l=1000), "u % 2")
W5_SQL = cross_sql("p.k = b.k", "p.k = b.k", COUNTED.format(s=100, l=1000), "u % 2")
W3K_PAIRS = f"WITH {EV} SELECT p.seq AS probe_id, b.seq AS match_id, CASE WHEN p.seq // 100 = b.seq // 100 THEN 'mutable' ELSE 'immutable' END AS tier FROM ev p JOIN ev b ON {live(1000, 100)} AND {T_Q3K}"

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def on_events(f):
    """A query over the events view."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return f(events(spark, sf_dir))

    return run


def register(name: str, f, sql: str | None = None) -> None:
    query(name, sql)(on_events(f))


# ---- the two-tier join -------------------------------------------------------------------

register("two_tier_self_new_left", lambda ev: two_tier_join(ev, Q3, W), W3_SQL)
register("two_tier_self_both", lambda ev: two_tier_join(ev, Q3, W, orientation="both"), per_probe(self_sql(f"(({T_Q3}) OR ({T_Q1}))", live(1000, 100))))
register("two_tier_cross_time", lambda ev: two_tier_join(ev, Q1, HOURLY, side=VIEWS), cross_sql(T_Q1, T_Q1R, timely(HOURLY), SIDE_ET))
register("two_tier_cross_count", lambda ev: two_tier_join(ev, Q1, W, side=PARITY), W1C_SQL)
register("two_tier_cross_count_large", lambda ev: two_tier_join(ev, Q1, CountWindow(2000, 200), side=PARITY), cross_sql(T_Q1, T_Q1R, COUNTED.format(s=200, l=2000), "u % 2"))
register("two_tier_cross_count_divided", lambda ev: two_tier_join(ev, Q1, CountWindow(3000, 300), TierConfig(delta="divided", lanes=10), side=PARITY), cross_sql(T_Q1, T_Q1R, COUNTED.format(s=300, l=3000), "u % 2"))
register("two_tier_band_time", lambda ev: two_tier_join(ev, Q2, WEEKLY), per_probe(self_sql(T_Q2, timely(WEEKLY))))
register("two_tier_three_conjuncts", lambda ev: two_tier_join(ev, Q3K, W, output="pairs"), W3K_PAIRS)
register("two_tier_not_equal", lambda ev: two_tier_join(ev, JoinSpec.parse("v > v AND k != k"), W), per_probe(self_sql("p.v > b.v AND p.k <> b.k", live(1000, 100))))
register("two_tier_non_strict", lambda ev: two_tier_join(ev, JoinSpec.parse("v >= v AND k <= k"), W), per_probe(self_sql("p.v >= b.v AND p.k <= b.k", live(1000, 100))))
register("two_tier_single_predicate", lambda ev: two_tier_join(ev, JoinSpec.parse("v > v"), W), per_probe(self_sql("p.v > b.v", live(1000, 100))))
register("two_tier_equal", lambda ev: two_tier_join(ev, JoinSpec.parse("k = k"), W, side=PARITY), W5_SQL)
register("two_tier_exact_eviction", lambda ev: two_tier_join(ev, Q3, W, TierConfig(evict="exact")), per_probe(self_sql(T_Q3, "b.seq < p.seq AND b.seq >= p.seq - 1000")))
register("two_tier_evict_delta", lambda ev: two_tier_join(ev, Q3, W, TierConfig(delta=20, evict="delta")), per_probe(self_sql(T_Q3, live(1000, 20))))
register("two_tier_bit_array", lambda ev: baselines.index_join("bit_array", ev, Q3, W), W3_SQL)
register("two_tier_grid", lambda ev: grid_block_join(ev, Q3, W, TierConfig()), W3_SQL)
register("tier_split_counts", lambda ev: two_tier_join(ev, Q3, W, output="tiers").where("n_matches > 0"), f"WITH {EV} SELECT p.seq AS probe_id, CASE WHEN p.seq // 100 = b.seq // 100 THEN 'mutable' ELSE 'immutable' END AS tier, CAST(count(*) AS BIGINT) AS n_matches, CAST(sum(b.seq) AS BIGINT) AS match_sum FROM ev p JOIN ev b ON {live(1000, 100)} AND {T_Q3} GROUP BY 1, 2")


@query("two_tier_per_window", f"""WITH {EV}, w AS (SELECT seq, v, k, et, epoch_us(ts) // 600000000 * 600000000 - j * 600000000 AS window_start FROM ev, unnest(generate_series(0, 5)) AS g(j))
SELECT CAST(a.window_start AS BIGINT) AS window_start, a.seq AS left_id, b.seq AS right_id FROM w a JOIN w b ON a.window_start = b.window_start AND a.et = 'view' AND b.et = 'click' AND a.v < b.v AND a.k > b.k""")
def two_tier_per_window(spark, sf_dir):
    found = per_window(events(spark, sf_dir), Q1, HOURLY, VIEWS)
    return found.withColumn("window_start", F.unix_micros("window_start"))


@query("two_tier_cross_product", cross_sql("p.net < b.net AND p.qty > b.qty", "p.net > b.net AND p.qty < b.qty", COUNTED.format(s=200, l=2000), "side", LI, "li"))
def two_tier_cross_product(spark, sf_dir):
    return two_tier_join(items(spark, sf_dir), JoinSpec.parse("net < net AND qty > qty"), CountWindow(2000, 200), side="side")


def _union(frames):
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _total(df: DataFrame, **names) -> DataFrame:
    cols = [F.lit(v).cast("long").alias(k) for k, v in names.items()]
    return df.agg(F.count("*").alias("n_probes"), F.sum("n_matches").alias("n_matches"), F.sum("match_sum").alias("match_sum")).select(*cols, "n_probes", "n_matches", "match_sum")


def _total_sql(inner: str, **names) -> str:
    cols = ", ".join(f"CAST({v} AS BIGINT) AS {k}" for k, v in names.items())
    return f"SELECT {cols}, CAST(count(*) AS BIGINT) AS n_probes, CAST(sum(n_matches) AS BIGINT) AS n_matches, CAST(sum(match_sum) AS BIGINT) AS match_sum FROM ({inner}) t"


SIZES = (600, 700, 800, 900, 1000)
register("window_sweep", lambda ev: _union([_total(two_tier_join(ev, Q3, CountWindow(n, n // 10)), length=n) for n in SIZES]), " UNION ALL ".join(_total_sql(per_probe(self_sql(T_Q3, live(n, n // 10))), length=n) for n in SIZES))
register("merge_interval_sweep", lambda ev: _union([_total(two_tier_join(ev, Q3, W, TierConfig(delta=d)), delta=d) for d in (20, 25, 50, 100)]), " UNION ALL ".join(_total_sql(W3_SQL, delta=d) for d in (20, 25, 50, 100)))
HOURS = (1, 2, 3, 4, 6)
register("band_delta_sweep", lambda ev: _union([_total(two_tier_join(ev, Q2, WEEKLY, TierConfig(delta=h * HOUR)), hours=h) for h in HOURS]), " UNION ALL ".join(_total_sql(per_probe(self_sql(T_Q2, timely(WEEKLY))), hours=h) for h in HOURS))
register("tier_share_sweep", lambda ev: _union([two_tier_join(ev, Q3, CountWindow(1000, s), output="tiers").groupBy("tier").agg(F.sum("n_matches").alias("n_matches")).withColumn("slide", F.lit(s).cast("long")) for s in (100, 200, 500)]),
         " UNION ALL ".join(f"SELECT tier, CAST(count(*) AS BIGINT) AS n_matches, CAST({s} AS BIGINT) AS slide FROM (WITH {EV} SELECT CASE WHEN p.seq // {s} = b.seq // {s} THEN 'mutable' ELSE 'immutable' END AS tier FROM ev p JOIN ev b ON {live(1000, s)} AND {T_Q3}) t{s} GROUP BY tier" for s in (100, 200, 500)))
register("lane_sweep", lambda ev: _union([_total(two_tier_join(ev, Q3, W, TierConfig(delta="divided", lanes=n)), lanes=n) for n in (1, 5, 10, 20)]), " UNION ALL ".join(_total_sql(W3_SQL, lanes=n) for n in (1, 5, 10, 20)))

register("two_tier_permutation_bits", lambda ev: baselines.index_join("permutation_bits", ev, Q3, W), W3_SQL)
register("two_tier_offset", lambda ev: baselines.index_join("permutation_offsets", ev, Q3, W), W3_SQL)
register("two_tier_permutation_bits_cross", lambda ev: baselines.index_join("permutation_bits", ev, Q1, W, side=PARITY), W1C_SQL)
register("two_tier_block_tasks", lambda ev: two_tier_join(ev, Q3, W, TierConfig(tasks=-1)), W3_SQL)

# Each stream has a window of its own: the left one 1,000 tuples by 100, the right one 600 by 60.
UNLIKE = (W, CountWindow(600, 60))
UNLIKE_PAIRS = (
    f"SELECT p.seq AS p, b.seq AS m FROM two p JOIN two b ON p.sd = 0 AND b.sd = 1 AND {COUNTED.format(s=60, l=600)} AND {T_Q1} "
    f"UNION ALL SELECT p.seq AS p, b.seq AS m FROM two p JOIN two b ON p.sd = 1 AND b.sd = 0 AND {COUNTED.format(s=100, l=1000)} AND {T_Q1R}"
)
register("two_tier_cross_windows", lambda ev: two_tier_join(ev, Q1, UNLIKE, side=PARITY), per_probe(UNLIKE_PAIRS, "SELECT seq FROM two", f"{EV}, {sided('u % 2')}"))

# Cross joins from 1,000 to 5,000 tuples, the slide whole or divided over ten lanes.
CROSS_SIZES = (1000, 2000, 3000, 4000, 5000)


def cross_totals(ev: DataFrame, tiers: TierConfig | None = None, method=two_tier_join, sizes=CROSS_SIZES) -> DataFrame:
    args = {"tiers": tiers} if tiers else {}
    both = stamped_streams(ev.select("seq", "v", "k", "u"), PARITY).select("seq", "v", "k", "side", "own", "n")
    return _union([_total(method(both, Q1, CountWindow(n, n // 10), side=STAMPED, **args), length=n) for n in sizes])


def cross_totals_sql(sizes=CROSS_SIZES) -> str:
    return " UNION ALL ".join(_total_sql(cross_sql(T_Q1, T_Q1R, COUNTED.format(s=n // 10, l=n), "u % 2"), length=n) for n in sizes)


register("cross_window_sweep", lambda ev: cross_totals(ev), cross_totals_sql())
register("cross_window_sweep_divided", lambda ev: cross_totals(ev, TierConfig(delta="divided", lanes=10)), cross_totals_sql())
register("two_tier_cross_count_whole", lambda ev: two_tier_join(ev, Q1, CountWindow(3000, 300), side=PARITY), cross_sql(T_Q1, T_Q1R, COUNTED.format(s=300, l=3000), "u % 2"))
register("two_tier_equal_large", lambda ev: two_tier_join(ev, JoinSpec.parse("k = k"), CountWindow(2000, 200), side=PARITY), cross_sql("p.k = b.k", "p.k = b.k", COUNTED.format(s=200, l=2000), "u % 2"))

# Shares of the open interval in a window of 1,000 tuples: 10 to 50 per cent.
SHARES = (100, 200, 300, 400, 500)


def share_sql(d: int) -> str:
    pairs = f"WITH {EV} SELECT CASE WHEN p.seq // {d} = b.seq // {d} THEN 'mutable' ELSE 'immutable' END AS tier FROM ev p JOIN ev b ON b.seq < p.seq AND b.seq >= p.seq - 1000 AND {T_Q3}"
    return f"SELECT tier, CAST(count(*) AS BIGINT) AS n_matches, CAST({d} AS BIGINT) AS delta FROM ({pairs}) t{d} GROUP BY tier"


def share_of(ev: DataFrame, d: int) -> DataFrame:
    tiers = two_tier_join(ev, Q3, CountWindow(1000, 100), TierConfig(delta=d, evict="exact"), output="tiers")
    return tiers.groupBy("tier").agg(F.sum("n_matches").alias("n_matches")).withColumn("delta", F.lit(d).cast("long"))


register("tier_share_sweep_exact", lambda ev: _union([share_of(ev, d) for d in SHARES]), " UNION ALL ".join(map(share_sql, SHARES)))

# ---- baselines ---------------------------------------------------------------------------

for _name in ("btree_window", "hash_intersect", "packed_tree_bits", "packed_tree_hash", "chain_index", "partitioned_merge_tree"):
    register(_name, lambda ev, n=_name: baselines.index_join(n, ev, Q3, W), W3_SQL)
register("chain_index_cross", lambda ev: baselines.index_join("chain_index", ev, Q1, W, side=PARITY), W1C_SQL)
register("packed_tree_band", lambda ev: baselines.index_join("packed_tree_bits", ev, Q2, WEEKLY), per_probe(self_sql(T_Q2, timely(WEEKLY))))
register("split_join", lambda ev: baselines.split_join(ev, Q3, W), W3_SQL)
register("broadcast_loop_join", lambda ev: baselines.broadcast_loop_join(ev, Q3, W), W3_SQL)
register("split_join_cross", lambda ev: baselines.split_join(ev, Q1, W, side=PARITY), W1C_SQL)
register("broadcast_loop_join_cross", lambda ev: baselines.broadcast_loop_join(ev, Q1, W, side=PARITY), W1C_SQL)
register("hash_window_join", lambda ev: baselines.hash_window_join(ev, JoinSpec.parse("k = k"), W, side=PARITY), W5_SQL)
register("hash_window_join_large", lambda ev: baselines.hash_window_join(ev, JoinSpec.parse("k = k"), CountWindow(2000, 200), side=PARITY), cross_sql("p.k = b.k", "p.k = b.k", COUNTED.format(s=200, l=2000), "u % 2"))
register("planned_join", lambda ev: planner.run(ev, Q3K, W, 10_000), per_probe(self_sql(T_Q3K, live(1000, 100))))

register("planned_join_short", lambda ev: planner.run(ev, Q3, CountWindow(60, 20), 10_000), per_probe(self_sql(T_Q3, live(60, 20))))
register("planned_join_long", lambda ev: planner.run(ev, Q3, CountWindow(5000, 500), 10_000), per_probe(self_sql(T_Q3, live(5000, 500))))

# The sizes at which the chain and the other designs are compared, self and cross.
CHAIN_SIZES = (500, 600, 700, 800, 900, 1000)


def self_totals(ev: DataFrame, name: str, sizes) -> DataFrame:
    return _union([_total(baselines.index_join(name, ev, Q3, CountWindow(n, n // 10)), length=n) for n in sizes])


def self_totals_sql(sizes) -> str:
    return " UNION ALL ".join(_total_sql(per_probe(self_sql(T_Q3, live(n, n // 10))), length=n) for n in sizes)


for _name in ("chain_index", "packed_tree_bits", "hash_intersect", "bit_array"):
    register(f"{_name}_sweep", lambda ev, n=_name: self_totals(ev, n, CHAIN_SIZES), self_totals_sql(CHAIN_SIZES))
register("chain_index_cross_sweep", lambda ev: cross_totals(ev, method=lambda *a, **k: baselines.index_join("chain_index", *a, **k)), cross_totals_sql())
register("packed_tree_cross_sweep", lambda ev: cross_totals(ev, method=lambda *a, **k: baselines.index_join("packed_tree_bits", *a, **k), sizes=(1000, 2000)), cross_totals_sql((1000, 2000)))
register("split_join_sweep", lambda ev: _union([_total(baselines.split_join(ev, Q3, CountWindow(n, n // 10)), length=n) for n in (500, 1000)]), self_totals_sql((500, 1000)))
register("broadcast_loop_sweep", lambda ev: _union([_total(baselines.broadcast_loop_join(ev, Q3, CountWindow(n, n // 10)), length=n) for n in (500, 1000)]), self_totals_sql((500, 1000)))

BATCH_SQL = "WITH r AS (SELECT p_partkey AS id, CAST(p_retailprice AS DOUBLE) AS price, CAST(p_size AS DOUBLE) AS size FROM part), j AS (SELECT a.id AS p, b.id AS m FROM r a JOIN r b ON a.price < b.price AND a.size > b.size) SELECT r.id AS probe_id, CAST(count(m) AS BIGINT) AS n_matches, CAST(coalesce(sum(m), 0) AS BIGINT) AS match_sum FROM r LEFT JOIN j ON j.p = r.id GROUP BY 1"
BATCH = JoinSpec.parse("price < price AND size > size")


def parts(spark, sf_dir):
    return scan(spark, sf_dir, "part", ["p_partkey", "p_retailprice", "p_size"]).select(F.col("p_partkey").cast("long").alias("id"), F.col("p_retailprice").cast("double").alias("price"), F.col("p_size").cast("double").alias("size"))


@query("ie_join_batch", BATCH_SQL)
def ie_join_batch(spark, sf_dir):
    p = parts(spark, sf_dir)
    return baselines.ie_join(p, p, BATCH)


@query("ie_join_packed_tree", BATCH_SQL)
def ie_join_packed_tree(spark, sf_dir):
    p = parts(spark, sf_dir)
    return baselines.ie_join(p, p, BATCH, method="packed_bits")


@query("ie_join_permutation_bits", BATCH_SQL)
def ie_join_permutation_bits(spark, sf_dir):
    p = parts(spark, sf_dir)
    return baselines.ie_join(p, p, BATCH, block_rows=256, method="permutation_bits")


@query("ie_join_chain", BATCH_SQL)
def ie_join_chain(spark, sf_dir):
    p = parts(spark, sf_dir)
    return baselines.ie_join(p, p, BATCH, block_rows=512, method="chain")


@query("nested_loop_batch", BATCH_SQL)
def nested_loop_batch(spark, sf_dir):
    p = parts(spark, sf_dir)
    return baselines.nested_loop_join(p, p, BATCH)


# ---- router, blocks, bitmaps -------------------------------------------------------------


@query("arrival_order", "SELECT row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1 AS seq, l_orderkey, l_linenumber, l_partkey, l_suppkey FROM lineitem")
def arrival_order(spark, sf_dir):
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    return assign_arrival(scan(spark, sf_dir, "lineitem", order), order).select("seq", *order[1:])


@query("order_arrival", "SELECT row_number() OVER (ORDER BY o_orderdate, o_orderkey) - 1 AS seq, o_totalprice AS price FROM orders")
def order_arrival(spark, sf_dir):
    return orders(spark, sf_dir).select("seq", "price")


register("permutation_array", lambda ev: blocks.permutation_array(ev, DELTA, "v", "k"), f"WITH {EV} SELECT seq // {DELTA} AS block_id, row_number() OVER (PARTITION BY seq // {DELTA} ORDER BY k, seq) AS pos_b, row_number() OVER (PARTITION BY seq // {DELTA} ORDER BY v, seq) AS pos_a FROM ev")
for _upper in (False, True):
    _cmp = "<=" if _upper else "<"
    register(f"offset_array_{'upper' if _upper else 'lower'}", lambda ev, up=_upper: blocks.offset_array(ev.where(f"{PARITY} = 0"), ev.where(f"{PARITY} = 1"), DELTA, "k", up),
             f"WITH {EV} SELECT r.seq // {DELTA} AS block_id, row_number() OVER (PARTITION BY r.seq // {DELTA} ORDER BY r.k, r.seq) AS pos, 1 + (SELECT count(*) FROM ev s WHERE s.u % 2 = 1 AND s.seq // {DELTA} = r.seq // {DELTA} AND s.k {_cmp} r.k) AS off FROM ev r WHERE r.u % 2 = 0")
register("predicate_bitmap_counts", lambda ev: bitmaps.predicate_bitmaps(ev, Q3, DELTA).groupBy("probe_id", F.col("pred_no").cast("long").alias("pred_no")).agg(F.sum(F.bitmap_count("bits")).alias("n_bits")),
         f"WITH {EV}, m AS (SELECT p.seq AS g, p.v > b.v AS t0, p.k < b.k AS t1 FROM ev p JOIN ev b ON p.seq // {DELTA} = b.seq // {DELTA} AND b.seq < p.seq) SELECT g AS probe_id, CAST(0 AS BIGINT) AS pred_no, count(*) AS n_bits FROM m WHERE t0 GROUP BY g UNION ALL SELECT g, CAST(1 AS BIGINT), count(*) FROM m WHERE t1 GROUP BY g")
register("and_stage_counts", lambda ev: bitmaps.matches_of(bitmaps.and_stage(bitmaps.predicate_bitmaps(ev, Q3, DELTA), 2)).where("n_matches > 0"),
         f"WITH {EV} SELECT p.seq AS probe_id, count(*) AS n_matches FROM ev p JOIN ev b ON p.seq // {DELTA} = b.seq // {DELTA} AND b.seq < p.seq AND {T_Q3} GROUP BY 1")
CORNERS = ((10, 5000), (40, 5000), (10, 500), (40, 500))
UNSAFE = "SELECT CAST({p} AS BIGINT) AS lanes, CAST({r} AS BIGINT) AS per_second, count(*) AS n, count(*) FILTER (slot = src) AS n_correct FROM (SELECT src, slow, last_value(CASE WHEN slow = 0 THEN src END IGNORE NULLS) OVER (PARTITION BY src % {p} ORDER BY at_us, slow, src ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS slot FROM (SELECT event_id AS src, 0 AS slow, event_id * 1000000 // {r} AS at_us FROM events UNION ALL SELECT event_id, 1, event_id * 1000000 // {r} + 2000 + (event_id * 7919 % 1000) * 40 FROM events) a) b WHERE slow = 1"


def _correct(df: DataFrame, p: int, r: int) -> DataFrame:
    return df.agg(F.count("*").alias("n"), F.sum(F.col("correct").cast("long")).alias("n_correct")).select(F.lit(p).cast("long").alias("lanes"), F.lit(r).cast("long").alias("per_second"), "n", "n_correct")


register("and_stage_unsafe_correctness", lambda ev: _union([_correct(bitmaps.and_stage_unsafe(bitmaps.arrivals(ev, p, r)), p, r) for p, r in CORNERS]), " UNION ALL ".join(UNSAFE.format(p=p, r=r) for p, r in CORNERS))
register("and_stage_keyed_correctness", lambda ev: _union([_correct(bitmaps.and_stage_keyed(bitmaps.arrivals(ev, p, r)), p, r) for p, r in CORNERS]), " UNION ALL ".join(f"SELECT CAST({p} AS BIGINT) AS lanes, CAST({r} AS BIGINT) AS per_second, count(*) AS n, count(*) AS n_correct FROM events" for p, r in CORNERS))
CATALOG = f"SELECT seq // {DELTA} AS block_id, seq // {DELTA} % 4 AS lane, seq // {DELTA} * {DELTA} AS seq_lo, seq // {DELTA} * {DELTA} + {DELTA} AS seq_hi, count(*) = {DELTA} AS frozen, count(*) AS n_rows, min(v) AS min1, max(v) AS max1, min(k) AS min2, max(k) AS max2 FROM ev GROUP BY seq // {DELTA}"
register("block_catalog", lambda ev: blocks.catalog(ev, DELTA, "v", "k", 4), f"WITH {EV} {CATALOG}")
register("block_catalog_after_eviction", lambda ev: blocks.evict(blocks.catalog(ev, DELTA, "v", "k", 4), 9000), f"WITH {EV} SELECT * FROM ({CATALOG}) t WHERE seq_hi > 9000")
register("block_rows", lambda ev: blocks.build_blocks(ev, DELTA, "v", "k", 4).select("block_id", "n_rows", F.element_at("v1", 1).alias("least_v"), F.element_at("ids", 1).alias("least_id"), F.aggregate("perm", F.lit(0).cast("long"), lambda a, x: a + x).alias("perm_sum")),
         f"WITH {EV} SELECT seq // {DELTA} AS block_id, count(*) AS n_rows, min(v) AS least_v, arg_min(seq, v * 1e9 + seq % {DELTA}) AS least_id, CAST(count(*) * (count(*) - 1) / 2 AS BIGINT) AS perm_sum FROM ev GROUP BY 1")
register("live_blocks_per_probe", lambda ev: blocks.live_blocks(live_range(ev, W, TierConfig(), "seq")), f"WITH {EV} SELECT seq AS probe_id, seq // 100 - greatest(0, seq // 100 - 9) AS n_blocks, greatest(0, seq // 100 - 9) AS oldest FROM ev")
register("lane_assignment", lambda ev: _union([blocks.lanes_of(ev, 1000, 200, 50, 4, p).withColumn("policy", F.lit(p)) for p in ("round_robin", "slot")]), f"WITH {EV}, b AS (SELECT DISTINCT seq // 50 AS block_id FROM ev) SELECT block_id, block_id % 4 AS lane, 'round_robin' AS policy FROM b UNION ALL SELECT block_id, block_id * 50 // 200 % 5, 'slot' FROM b")
register("block_envelope_check", lambda ev: blocks.envelopes(ev.select(F.floor(F.col("seq") / 10).cast("long").alias("block_id"), (F.col("u") % 4).alias("part"))), f"WITH {EV} SELECT seq // 10 AS block_id, count(DISTINCT u % 4) AS n_parts, count(DISTINCT u % 4) = 4 AS complete FROM ev GROUP BY 1")

register("mutable_tier_range", lambda ev: blocks.mutable_ranges(ev, DELTA, "v", ">").where("n > 0"),
         f"WITH {EV} SELECT p.seq AS probe_id, count(*) AS n, CAST(sum(b.seq) AS BIGINT) AS s FROM ev p JOIN ev b ON p.seq // {DELTA} = b.seq // {DELTA} AND b.seq < p.seq AND p.v > b.v GROUP BY 1")
WAYS = ("hash", "round_robin", "direct", "broadcast")
register("partitioner_placement", lambda ev: _union([placement(ev, k, 4) for k in WAYS]),
         " UNION ALL ".join(f"SELECT '{k}' AS kind, CAST(count(*) * {4 if k == 'broadcast' else 1} AS BIGINT) AS n, CAST({4 if k == 'broadcast' else 1} AS BIGINT) AS spread FROM events" for k in WAYS))

# ---- state and cost models ---------------------------------------------------------------

LAG_SLIDES, LAG_RATES = (25, 100), (5000, 7000)


def lag_sql(slide: int, rate: int, policy: str) -> str:
    lag = rate * 6000 // 1_000_000
    x = f"n - greatest(n - {lag}, 0) // {slide if policy == 'round_robin' else 10} * {slide if policy == 'round_robin' else 10}"
    return f"SELECT CAST({slide} AS BIGINT) AS slide, CAST({rate} AS BIGINT) AS per_second, '{policy}' AS policy, CAST(3 * sum({x}) AS BIGINT) AS lag_sum FROM (SELECT event_id AS n FROM events) e"


register("state_lag_sweep", lambda ev: state.lag_sweep(ev, LAG_SLIDES, LAG_RATES, 6000, 10, 4), " UNION ALL ".join(lag_sql(s, r, p) for s in LAG_SLIDES for r in LAG_RATES for p in ("round_robin", "cache")))

# Memory of both designs over one window of several sizes, from the blocks that a window holds.
MEMORY_SIZES = (1000, 2000, 4000, 8000)


def memory_of(ev: DataFrame, n: int) -> DataFrame:
    held = blocks.catalog(ev.where(F.col("seq") < n), n // 10, "v", "k", 4)
    rows = [measures.memory_immutable(held).withColumn("design", F.lit("permutation")), measures.memory_tree(held).withColumn("design", F.lit("merge_tree"))]
    return _union(rows).groupBy("design").agg(F.sum("bytes").alias("bytes")).withColumn("length", F.lit(n).cast("long"))


def memory_sql(n: int) -> str:
    held = f"(SELECT event_id // {n // 10} AS b, count(*) AS c FROM events WHERE event_id < {n} GROUP BY 1) h{n}"
    one = f"SELECT 'permutation' AS design, CAST(sum(c * 16 + (c + 7) // 8) AS BIGINT) AS bytes, CAST({n} AS BIGINT) AS length FROM {held}"
    return f"{one} UNION ALL SELECT 'merge_tree', CAST(sum(c * 32 + (c + 31) // 32 * 32 + c * 16) AS BIGINT), CAST({n} AS BIGINT) FROM {held}"


register("memory_by_window", lambda ev: _union([memory_of(ev, n) for n in MEMORY_SIZES]), " UNION ALL ".join(map(memory_sql, MEMORY_SIZES)))
ROBIN, CACHE = StatePolicy("round_robin", lag=30), StatePolicy("cache", lag=5, sync_every=10)
LAG = "WITH f AS (SELECT event_id AS n, lane FROM events, unnest(generate_series(0, 3)) AS g(lane)) SELECT CAST(lane AS BIGINT) AS lane, count(*) AS n, CAST(sum({x}) AS BIGINT) AS lag_sum, CAST(max({x}) AS BIGINT) AS lag_max FROM f GROUP BY lane"
register("state_lag_round_robin", lambda ev: state.state_lag(ev, ROBIN, DELTA, 4), LAG.format(x="n - greatest(n - 30, 0) // 100 * 100"))
register("state_lag_cache", lambda ev: state.state_lag(ev, CACHE, DELTA, 4), LAG.format(x="CASE WHEN lane = 0 THEN 0 ELSE n - greatest(n - 5, 0) // 10 * 10 END"))
register("state_lag_stamped", lambda ev: state.state_lag(ev, StatePolicy(), DELTA, 4), LAG.format(x="0"))
FALSE = f"WITH {EV}, k AS (SELECT *, {{known}} AS kn FROM ev), x AS (SELECT *, greatest(0, (kn // 100 - 9) * 100) AS a, greatest(0, (seq // 100 - 9) * 100) AS z FROM k) SELECT p.seq AS probe_id, count(*) AS n_false FROM x p JOIN ev b ON b.seq >= p.a AND b.seq < p.z AND {T_Q3} GROUP BY 1"
register("false_positive_pairs", lambda ev: state.false_positives(ev, Q3, W, ROBIN, DELTA), FALSE.format(known="greatest(seq - 30, 0) // 100 * 100"))
register("false_positive_pairs_cache", lambda ev: state.false_positives(ev, Q3, W, CACHE, DELTA), FALSE.format(known="greatest(seq - 5, 0) // 10 * 10"))
register("memory_model_mutable", lambda ev: measures.memory_mutable(ev, DELTA, 2), f"WITH {EV} SELECT seq // {DELTA} AS block_id, CAST(count(*) * 2 * 24 + 4096 AS BIGINT) AS bytes FROM ev GROUP BY 1")
register("memory_model_immutable", lambda ev: measures.memory_immutable(blocks.catalog(ev, DELTA, "v", "k", 4)), f"WITH {EV} SELECT seq // {DELTA} AS block_id, CAST(count(*) * 16 + (count(*) + 7) // 8 AS BIGINT) AS bytes FROM ev GROUP BY 1")
register("memory_model_merge_tree", lambda ev: measures.memory_tree(blocks.catalog(ev, DELTA, "v", "k", 4)), f"WITH {EV} SELECT seq // {DELTA} AS block_id, CAST(count(*) * 32 + (count(*) + 31) // 32 * 32 + count(*) * 16 AS BIGINT) AS bytes FROM ev GROUP BY 1")
register("match_rate_by_slide", lambda ev: measures.match_rate(two_tier_join(ev, Q3, W), 100), f"SELECT probe_id // 100 AS slide, count(*) AS n_probes, CAST(sum(n_matches) AS BIGINT) AS n_matches FROM ({W3_SQL}) t GROUP BY 1")
LATENCY = "WITH q AS (SELECT event_id AS g, event_id % 4 AS lane, event_id * 1000000 // 1500 AS a, row_number() OVER (PARTITION BY event_id % 4 ORDER BY event_id) AS i FROM events), l AS (SELECT g, lane, CAST(max(a - (i - 1) * 2600) OVER (PARTITION BY lane ORDER BY g ROWS UNBOUNDED PRECEDING) + i * 2600 - a AS BIGINT) AS latency_us FROM q)"
register("latency_modelled", lambda ev: measures.latency_model(ev, 4, 1500, 2600), f"{LATENCY} SELECT g AS probe_id, lane, latency_us FROM l")
register("latency_cdf_modelled", lambda ev: measures.latency_cdf(measures.latency_model(ev, 4, 1500, 2600)), f"{LATENCY}, c AS (SELECT latency_us, sum(count(*)) OVER (ORDER BY latency_us) * 100 AS seen, sum(count(*)) OVER () AS n FROM l GROUP BY latency_us) SELECT CAST(pct AS BIGINT) AS pct, min(latency_us) AS latency_us FROM c, unnest([50, 75, 95, 100]) AS t(pct) WHERE seen >= pct * n GROUP BY pct")
register("completeness", lambda ev: relational.answer_diff(two_tier_join(ev, Q3, W), grid_block_join(ev, Q3, W, TierConfig())), "SELECT CAST(0 AS BIGINT) AS probe_id, CAST(0 AS BIGINT) AS n_matches, CAST(0 AS BIGINT) AS match_sum, 'first' AS only_in WHERE false")
register("work_counters", lambda ev: two_tier_join(ev, Q3, W, TierConfig(method="bits"), output="work").select("block", "probes", "stored", "bits_scanned"), f"WITH {EV}, p AS (SELECT greatest(0, seq // 100 - 9) AS a, seq // 100 AS z FROM ev), s AS (SELECT seq // 100 AS block, count(*) AS stored FROM ev GROUP BY 1), c AS (SELECT block, stored, (SELECT count(*) FROM p WHERE a <= block AND z >= block) AS probes FROM s) SELECT block, probes, stored, probes * stored AS bits_scanned FROM c")

# ---- operators around the methods --------------------------------------------------------

register("semi_inequality", lambda ev: relational.semi_inequality(two_tier_join(ev, Q3K, W)), f"SELECT DISTINCT probe_id FROM ({W3K_PAIRS}) t")
register("anti_inequality", lambda ev: relational.anti_inequality(two_tier_join(ev, Q3K, W)), f"SELECT event_id AS probe_id FROM events WHERE event_id NOT IN (SELECT probe_id FROM ({W3K_PAIRS}) t)")
register("top_k_matches", lambda ev: relational.top_k_matches(two_tier_join(ev, Q3K, W, output="pairs").drop("tier"), 3, [F.desc("match_id")]), f"SELECT probe_id, match_id, rank FROM (SELECT probe_id, match_id, row_number() OVER (PARTITION BY probe_id ORDER BY match_id DESC) AS rank FROM ({W3K_PAIRS}) t) x WHERE rank <= 3")
register("distinct_partners", lambda ev: relational.distinct_partners(two_tier_join(ev, Q3K, W, output="pairs")), f"SELECT probe_id, count(DISTINCT match_id) AS n_partners FROM ({W3K_PAIRS}) t GROUP BY 1")
register("approximate_partners", lambda ev: relational.approximate_partners(two_tier_join(ev, Q3K, W, output="pairs")))
_SLIDED = lambda ev: two_tier_join(ev, Q3K, W, output="pairs").withColumn("slide", F.floor(F.col("probe_id") / 1000).cast("long"))
register("report_cube", lambda ev: relational.report_cube(_SLIDED(ev), ["tier", "slide"]).na.fill("all", ["tier"]).na.fill(-1, ["slide"]), f"SELECT coalesce(tier, 'all') AS tier, coalesce(slide, -1) AS slide, CAST(GROUPING_ID(tier, slide) AS BIGINT) AS level, count(*) AS n FROM (SELECT tier, probe_id // 1000 AS slide FROM ({W3K_PAIRS}) t) x GROUP BY CUBE (tier, slide)")
register("report_rollup", lambda ev: relational.report_rollup(_SLIDED(ev), ["tier", "slide"]).na.fill("all", ["tier"]).na.fill(-1, ["slide"]), f"SELECT coalesce(tier, 'all') AS tier, coalesce(slide, -1) AS slide, CAST(GROUPING_ID(tier, slide) AS BIGINT) AS level, count(*) AS n FROM (SELECT tier, probe_id // 1000 AS slide FROM ({W3K_PAIRS}) t) x GROUP BY ROLLUP (tier, slide)")
register("slide_report", lambda ev: relational.slide_report(two_tier_join(ev, Q3, W), 500).na.fill(0, ["change"]), f"WITH s AS (SELECT probe_id // 500 AS slide, CAST(sum(n_matches) AS BIGINT) AS n FROM ({W3_SQL}) t GROUP BY 1) SELECT slide, n, rank() OVER (ORDER BY n DESC) AS rank, CAST(sum(n) OVER (ORDER BY slide) AS BIGINT) AS running, coalesce(n - lag(n) OVER (ORDER BY slide), 0) AS change FROM s")
register("common_pairs", lambda ev: relational.common_pairs(two_tier_join(ev, Q3K, W, output="pairs").drop("tier"), two_tier_join(ev, Q3K, CountWindow(600, 60), output="pairs").drop("tier")), f"WITH {EV} SELECT p.seq AS probe_id, b.seq AS match_id FROM ev p JOIN ev b ON {live(1000, 100)} AND {live(600, 60)} AND {T_Q3K}")
register("interval_join", lambda ev: relational.interval_join(ev.where("et = 'click'"), ev.where("et = 'purchase'"), 0, 600).select(F.col("l.seq").alias("left_id"), F.col("r.seq").alias("right_id")), f"WITH {EV} SELECT l.seq AS left_id, r.seq AS right_id FROM ev l JOIN ev r ON l.et = 'click' AND r.et = 'purchase' AND r.ts BETWEEN l.ts AND l.ts + INTERVAL 600 SECOND")
register("as_of_join", lambda ev: relational.as_of_join(ev.where("et = 'click'"), ev.where("et = 'view'"), "ts", ["u"], "v").na.fill(-1.0, ["v"]), f"WITH {EV} SELECT l.seq, coalesce((SELECT arg_max(r.v, r.ts) FROM ev r WHERE r.et = 'view' AND r.u = l.u AND r.ts <= l.ts), -1) AS v FROM ev l WHERE l.et = 'click'")
register("hopping_counts", lambda ev: relational.hopping(ev, HOUR, 600).groupBy(F.unix_micros("window_start").alias("window_start")).agg(F.count("*").alias("n")), f"WITH {EV} SELECT CAST(epoch_us(ts) // 600000000 * 600000000 - j * 600000000 AS BIGINT) AS window_start, count(*) AS n FROM ev, unnest(generate_series(0, 5)) AS g(j) GROUP BY 1")
register("tumbling_counts", lambda ev: relational.tumbling(ev, HOUR).groupBy(F.unix_micros("window_start").alias("window_start")).agg(F.count("*").alias("n")), f"WITH {EV} SELECT CAST(epoch_us(ts) // 3600000000 * 3600000000 AS BIGINT) AS window_start, count(*) AS n FROM ev GROUP BY 1")
register("sessions", lambda ev: relational.sessions(ev, 6 * HOUR, "u").select("u", F.unix_micros("start").alias("start"), F.unix_micros("stop").alias("stop"), "n"),
         f"WITH {EV}, g AS (SELECT u, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY u ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM ev), s AS (SELECT u, ts, sum(new) OVER (PARTITION BY u ORDER BY ts) AS i FROM g) SELECT u, epoch_us(min(ts)) AS start, epoch_us(max(ts)) + 21600000000 AS stop, count(*) AS n FROM s GROUP BY u, i")
_ARRIVE = "(seq + seq * 7919 % 1000) * 1000000 + seq"
register("late_split", lambda ev: relational.late_split(ev.withColumn("arr", F.expr(_ARRIVE)), DAY, "et", "arr").groupBy("et", "late").agg(F.count("*").alias("n")), f"WITH {EV}, a AS (SELECT *, (seq + seq * 7919 % 1000) * 1000000 + seq AS arr FROM ev), l AS (SELECT et, coalesce(max(ts) OVER (PARTITION BY et ORDER BY arr ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) - ts > INTERVAL 1 DAY, false) AS late FROM a) SELECT et, late, count(*) AS n FROM l GROUP BY 1, 2")
register("dedupe", lambda ev: relational.dedupe(ev.unionByName(ev).select("seq", "u"), ["seq"]), f"WITH {EV} SELECT seq, u FROM ev")
register("slide_numbers", lambda ev: ev.groupBy(slide_of("ts", DAY).alias("slide")).agg(F.count("*").alias("n")), f"WITH {EV} SELECT CAST(epoch_us(ts) // 86400000000 AS BIGINT) AS slide, count(*) AS n FROM ev GROUP BY 1")


register("offset_search", lambda ev: blocks.offset_search(ev.where(f"{PARITY} = 0"), ev.where(f"{PARITY} = 1"), DELTA, "k"), f"WITH {EV} SELECT r.seq AS probe_id, (SELECT count(*) FROM ev s WHERE s.u % 2 = 1 AND s.seq // {DELTA} = r.seq // {DELTA} - 1 AND s.k < r.k) AS below FROM ev r WHERE r.u % 2 = 0")
register("fan_out_roles", lambda ev: fan_out(ev, 4, delta=DELTA).groupBy("lane", "role").agg(F.count("*").alias("n")), f"WITH {EV} SELECT CAST(lane AS INTEGER) AS lane, 'probe' AS role, count(*) AS n FROM ev, unnest(generate_series(0, 3)) AS g(lane) GROUP BY 1 UNION ALL SELECT CAST(seq // {DELTA} % 4 AS INTEGER), 'insert', count(*) FROM ev GROUP BY 1")
register("merge_queue", lambda ev: split_at_merge(ev.withColumn("batch", F.floor(F.col("seq") / 250).cast("long")), DELTA, "batch").groupBy("batch", "piece", "queued").agg(F.count("*").alias("n")), f"WITH {EV}, p AS (SELECT seq // 250 AS batch, seq // {DELTA} AS piece FROM ev), q AS (SELECT *, piece > min(piece) OVER (PARTITION BY batch) AS queued FROM p) SELECT batch, piece, queued, count(*) AS n FROM q GROUP BY 1, 2, 3")
register("in_band_udf", lambda ev: ev.where(in_band(10.0)("v", "k")).select("seq"), f"WITH {EV} SELECT seq FROM ev WHERE abs(v - k) < 10")
register("range_count_udaf", lambda ev: ev.withColumn("bound", F.lit(50.0)).groupBy("et").agg(range_count("<")("v", "bound").alias("above")), f"WITH {EV} SELECT et, count(*) FILTER (v > 50) AS above FROM ev GROUP BY et")
register("lateral_top_k", lambda ev: _lateral(ev), f"WITH {EV}, d AS (SELECT p.seq AS probe_id, b.seq AS match_id, row_number() OVER (PARTITION BY p.seq ORDER BY b.seq DESC) AS r FROM ev p JOIN ev b ON p.et = 'purchase' AND b.u = p.u AND b.seq < p.seq AND b.v > p.v) SELECT probe_id, match_id FROM d WHERE r <= 2")


def _lateral(ev: DataFrame) -> DataFrame:
    """The two latest earlier events of the same user with a greater value, for each purchase."""
    return relational.latest_greater(ev, "u", "v", 2, "et = 'purchase'")


@query("pair_table_udtf", f"WITH {EV} SELECT seq // {DELTA} AS block_id, count(*) FILTER (v > 50) AS n FROM ev GROUP BY 1 HAVING count(*) FILTER (v > 50) > 0")
def pair_table_udtf(spark, sf_dir):
    spark.udtf.register("sorted_places", pair_table())
    blocks.build_blocks(events(spark, sf_dir), DELTA, "v", "k", 4).select("block_id", "v1").createOrReplaceTempView("frozen_blocks")
    return spark.sql("SELECT block_id, count(*) AS n FROM frozen_blocks, LATERAL sorted_places(v1, 50.0D, '<') GROUP BY block_id")


INSERTIONS = "WITH d AS (SELECT epoch_us(ts) // 86400000000 AS day, count(*) AS n FROM events GROUP BY 1), t AS (SELECT day, CAST(sum(n) OVER (ORDER BY day ROWS BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS w, n AS delta FROM d)"
register("insertion_cost_model", lambda ev: measures.insertion_model(_weeks(ev)),
         f"{INSERTIONS} SELECT w, delta, CAST(ceil(log2(w)) AS BIGINT) AS btree, CAST(ceil(log2(delta)) AS BIGINT) AS two_tier, CAST(ceil(log2(w / 8.0)) + 3 AS BIGINT) AS merge_tree FROM t")


def _weeks(ev: DataFrame) -> DataFrame:
    """(w, delta): for every day with events, the tuples of a window of the last seven such days, and of the interval of the day."""
    days = ev.groupBy(slide_of("ts", DAY).alias("day")).agg(F.count("*").alias("delta"))
    return days.select(F.sum("delta").over(Window.orderBy("day").rowsBetween(-6, 0)).alias("w"), "delta")


register("equi_residual", lambda ev: relational.equi_residual_join(ev.where("et = 'click'").select("u", "seq", "v"), ev.where("et = 'view'").select("u", "seq", "v"), ["u"], lambda l, r: (r["seq"] < l["seq"]) & (r["v"] > l["v"]), "shuffle_hash").select(F.col("l.seq").alias("left_id"), F.col("r.seq").alias("right_id")),
         f"WITH {EV} SELECT l.seq AS left_id, r.seq AS right_id FROM ev l JOIN ev r ON l.et = 'click' AND r.et = 'view' AND l.u = r.u AND r.seq < l.seq AND r.v > l.v")
register("date_parts", lambda ev: ev.select("seq", *date_parts("ts")), f"WITH {EV} SELECT seq, year(ts) AS y, month(ts) AS m, day(ts) AS d, hour(ts) AS h FROM ev")


@query("json_fields", "SELECT event_id AS seq, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k FROM events")
def json_fields(spark, sf_dir):
    return scan(spark, sf_dir, "events").select(F.col("event_id").alias("seq"), json_field("props", "$.k").alias("k"))


register("rank_maps", lambda ev: blocks.build_blocks(ev, DELTA, "v", "k", 4).select("block_id", F.element_at(rank_map("ids", "perm"), 1).cast("long").alias("rank_of_first")),
         f"WITH {EV}, o AS (SELECT seq // {DELTA} AS block_id, row_number() OVER (PARTITION BY seq // {DELTA} ORDER BY k, seq) AS pos, row_number() OVER (PARTITION BY seq // {DELTA} ORDER BY v, seq) - 1 AS rank FROM ev) SELECT block_id, rank AS rank_of_first FROM o WHERE pos = 1")


@query("band_grid_join", "WITH e AS (SELECT vec_id, CAST(embedding[1] AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y FROM embeddings) SELECT a.vec_id AS left_id, b.vec_id AS right_id FROM e a JOIN e b ON a.vec_id < b.vec_id AND abs(a.x - b.x) < 0.03 AND abs(a.y - b.y) < 0.03")
def band_grid_join(spark, sf_dir):
    e = scan(spark, sf_dir, "embeddings").select("vec_id", F.element_at("embedding", 1).cast("double").alias("x"), F.element_at("embedding", 2).cast("double").alias("y"))
    found = relational.band_grid_join(e, e, [("x", 0.03), ("y", 0.03)])
    return found.where("l.vec_id < r.vec_id").select(F.col("l.vec_id").alias("left_id"), F.col("r.vec_id").alias("right_id"))


@query("semi_join_theta", "SELECT s_suppkey FROM supplier s WHERE EXISTS (SELECT 1 FROM customer c WHERE s.s_acctbal < c.c_acctbal AND s.s_suppkey > c.c_custkey)")
def semi_join_theta(spark, sf_dir):
    s = scan(spark, sf_dir, "supplier", ["s_suppkey", "s_acctbal"]).select(F.col("s_suppkey").alias("id"), F.col("s_acctbal").alias("bal"))
    c = scan(spark, sf_dir, "customer", ["c_custkey", "c_acctbal"]).select(F.col("c_custkey").alias("id"), F.col("c_acctbal").alias("bal"))
    return relational.theta_join(s, c, JoinSpec.parse("bal < bal AND id > id"), "left_semi").select(F.col("l.id").alias("s_suppkey"))


# One side of the events is shifted down by a part of the greatest value, so that fewer pairs match.
SYN = f"WITH {EV}, b AS (SELECT seq, u, k AS y, v + CASE WHEN u % 2 = 0 THEN {{shift}} * (SELECT max(v) FROM ev) ELSE 0 END AS x FROM ev), {sided('u % 2', 'b')}, j AS (SELECT b.seq AS m FROM two p JOIN two b ON p.sd = 0 AND b.sd = 1 AND {{live}} AND p.x > b.x AND p.y < b.y UNION ALL SELECT b.seq FROM two p JOIN two b ON p.sd = 1 AND b.sd = 0 AND {{live}} AND p.x < b.x AND p.y > b.y) SELECT CAST({{pct}} AS BIGINT) AS overlap_pct, (SELECT count(*) FROM two) AS n_probes, count(*) AS n_matches, CAST(coalesce(sum(m), 0) AS BIGINT) AS match_sum FROM j"
OVERLAPS = (100, 75, 50, 25)
APART = JoinSpec.parse("x > x AND y < y")


def match_rates_sql(length: int) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({SYN.format(shift=p / 100 - 1, live=COUNTED.format(s=length // 10, l=length), pct=p)}) t{p}" for p in OVERLAPS)


def match_rates(ev: DataFrame, length: int) -> DataFrame:
    top = ev.agg(F.max("v")).first()[0] or 0.0
    shifted = lambda p: ev.select("seq", "u", F.col("k").alias("y"), (F.col("v") + F.when(F.expr(PARITY) == 0, F.lit((p / 100 - 1) * top)).otherwise(F.lit(0.0))).alias("x"))
    return _union([_total(two_tier_join(shifted(p), APART, CountWindow(length, length // 10), side=PARITY), overlap_pct=p) for p in OVERLAPS])


register("synthetic_match_rate_wide", lambda ev: match_rates(ev, 2500), match_rates_sql(2500))
register("synthetic_match_rate", lambda ev: match_rates(ev, 1000), match_rates_sql(1000))


# ---- streaming forms ---------------------------------------------------------------------

ROCKS = ("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")


def with_lane_state(spark, sf_dir, files: int, **kw) -> DataFrame:
    """Lane state in the state store, replayed in some batches, as counts."""
    before = spark.conf.get(ROCKS[0], None)
    spark.conf.set(*ROCKS)
    try:
        rows = drain(stream.two_tier_stream(replay(events(spark, sf_dir), "seq", files), **kw))
    finally:
        spark.conf.unset(ROCKS[0]) if before is None else spark.conf.set(ROCKS[0], before)
    return rows.groupBy("probe_id").agg(F.sum("n").alias("n_matches"), F.sum("s").alias("match_sum"))


def in_micro_batches(spark, sf_dir, files: int, **kw) -> DataFrame:
    return stream.two_tier_batches(replay(events(spark, sf_dir), "seq", files), **kw).drop("queued")


BAND_SQL = per_probe(self_sql(T_Q2, timely(WEEKLY)))
TIMED_SQL = cross_sql(T_Q1, T_Q1R, timely(HOURLY), SIDE_ET)
STREAMED = {
    "": (W3_SQL, {"spec": Q3, "window": W}),
    "_cross": (W1C_SQL, {"spec": Q1, "window": W, "side": PARITY}),
    "_time": (BAND_SQL, {"spec": Q2, "window": WEEKLY, "tiers": TierConfig(delta=6 * HOUR)}),
    "_cross_time": (TIMED_SQL, {"spec": Q1, "window": HOURLY, "side": VIEWS}),
}
for _kind, (_sql, _kw) in STREAMED.items():
    query(f"stream_two_tier{_kind or '_state'}", _sql)(lambda spark, sf_dir, kw=_kw: with_lane_state(spark, sf_dir, 3, **kw))
    query(f"stream_micro_batch{_kind}" if _kind else "stream_two_tier_micro_batch", _sql)(lambda spark, sf_dir, kw=_kw: in_micro_batches(spark, sf_dir, 3, **kw))


LOTS = 100  # of 2,500 tuples in a micro-batch


@query("stream_merge_queue", f"WITH q AS (SELECT event_id AS seq, event_id // {DELTA} > (event_id // 2500 * 2500) // {DELTA} AS queued FROM events) SELECT queued, count(*) AS n FROM q GROUP BY 1")
def stream_merge_queue(spark, sf_dir):
    """How many tuples wait for a merge and then drain, in batches of 2,500; a micro-batch takes up to a hundred of them."""
    ev = events(spark, sf_dir)
    files = -(-ev.count() // (2500 * LOTS))
    return stream.two_tier_batches(replay(ev, "seq", files), Q3, W, lot=2500).groupBy("queued").agg(F.count("*").alias("n"))


@query("stream_native_lane_join", f"WITH {EV} SELECT l.seq AS left_id, r.seq AS right_id FROM ev l JOIN ev r ON l.et = 'view' AND r.et = 'click' AND r.ts BETWEEN l.ts - INTERVAL 1 HOUR AND l.ts + INTERVAL 1 HOUR AND l.v < r.v AND l.k > r.k")
def stream_native_lane_join(spark, sf_dir):
    return drain(stream.native_lane_join(replay(events(spark, sf_dir), "seq", 2), Q1, VIEWS, HOUR))


@query("stream_hash_equi", f"WITH {EV} SELECT l.seq AS left_id, r.seq AS right_id FROM ev l JOIN ev r ON l.et = 'view' AND r.et = 'click' AND l.k = r.k AND r.ts BETWEEN l.ts - INTERVAL 6 HOUR AND l.ts + INTERVAL 6 HOUR")
def stream_hash_equi(spark, sf_dir):
    return drain(stream.hash_equi_stream(replay(events(spark, sf_dir), "seq", 2), "k", "k", VIEWS, 6 * HOUR))
