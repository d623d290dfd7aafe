"""How far each lane knows the window position, and what a stale position costs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.spec import CountWindow, JoinSpec, StatePolicy


def known_position(n, lane, policy: StatePolicy, delta: int):
    """The window position that a lane holds when the true one is n."""
    if policy.kind in ("stamped", "slot"):
        return n
    if policy.kind == "round_robin":  # told at merges, after a delay
        return F.floor(F.greatest(n - policy.lag, F.lit(0)) / delta) * delta
    if policy.kind == "cache":  # lane 0 publishes each tuple, the others poll
        polled = F.floor(F.greatest(n - policy.lag, F.lit(0)) / policy.sync_every) * policy.sync_every
        return F.when(lane == 0, n).otherwise(polled)
    raise ValueError(f"unknown policy {policy.kind!r}")


def state_lag(df: DataFrame, policy: StatePolicy, delta: int, lanes: int, place: str = "seq") -> DataFrame:
    """(lane, n, lag_sum, lag_max): distance of each lane's known position from the true one, over all arrivals."""
    fanned = df.select(F.col(place).alias("n"), F.explode(F.sequence(F.lit(0), F.lit(lanes - 1))).alias("lane"))
    lag = F.col("n") - known_position(F.col("n"), F.col("lane"), policy, delta)
    return fanned.groupBy(F.col("lane").cast("long").alias("lane")).agg(F.count("*").alias("n"), F.sum(lag).cast("long").alias("lag_sum"), F.max(lag).cast("long").alias("lag_max"))


def false_positives(df: DataFrame, spec: JoinSpec, window: CountWindow, policy: StatePolicy, delta: int, place: str = "seq") -> DataFrame:
    """(probe_id, n_false): matches with expired tuples that a lane other than the first still holds.

    Expired tuples that the stale position keeps alive lie in [lo(known), lo(n)); the probe
    meets them by an equi-join on merge intervals.
    """
    fields = sorted({c.left for c in spec.conjuncts} | {c.right for c in spec.conjuncts})
    lo = lambda n: F.greatest((F.floor(n / window.slide) - (window.length // window.slide - 1)) * window.slide, F.lit(0)).cast("long")
    known = known_position(F.col(place), F.lit(1), policy, delta)
    probes = df.select(F.struct(F.col(place).alias("g"), lo(known).alias("from"), lo(F.col(place)).alias("to"), *fields).alias("l")).where("l.from < l.to")
    visits = probes.withColumn("block", F.explode(F.sequence(F.floor(F.col("l.from") / delta), F.floor((F.col("l.to") - 1) / delta))))
    stored = df.select(F.floor(F.col(place) / delta).alias("block"), F.struct(F.col(place).alias("g"), *fields).alias("r"))
    hits = visits.join(stored, "block").where("r.g >= l.from and r.g < l.to").where(spec.holds("l", "r"))
    return hits.groupBy(F.col("l.g").alias("probe_id")).agg(F.count("*").alias("n_false"))


def lag_sweep(df: DataFrame, slides: tuple[int, ...], rates: tuple[int, ...], delay_us: int, sync_every: int, lanes: int, place: str = "seq") -> DataFrame:
    """(slide, per_second, policy, lag_sum): the lag of lanes other than the first, by slide and rate of arrival.

    A message takes delay_us, in which the stream goes on by rate * delay tuples.
    """
    out = None
    for slide in slides:
        for rate in rates:
            lag = rate * delay_us // 1_000_000
            for policy in (StatePolicy("round_robin", lag=lag), StatePolicy("cache", lag=lag, sync_every=sync_every)):
                part = state_lag(df, policy, slide, lanes, place).where("lane > 0").agg(F.sum("lag_sum").alias("lag_sum"))
                part = part.select(F.lit(slide).cast("long").alias("slide"), F.lit(rate).cast("long").alias("per_second"), F.lit(policy.kind).alias("policy"), "lag_sum")
                out = part if out is None else out.unionByName(part)
    return out
