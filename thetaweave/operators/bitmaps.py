"""The vertical layout: a bitmap for each conjunct over the open interval, and the AND stage."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from thetaweave.functions.kernels import Block, run_of
from thetaweave.operators.two_tier import tests_of
from thetaweave.spec import JoinSpec

SPAN_US = 1 << 26  # of arrival times in one window
BUCKET = 1 << 15  # bits of one bitmap, as Spark's own bitmap functions cut them


def predicate_bitmaps(df: DataFrame, spec: JoinSpec, delta: int, place: str = "seq") -> DataFrame:
    """(probe_id, pred_no, bucket, bits): for each conjunct, which earlier tuples of the probe's open interval satisfy it.

    A bit's position is the tuple's place inside the interval, so bits of two conjuncts line up.  Each
    interval is one group, and its bit arrays are made from runs of its sorted fields; no pair becomes a row.
    """
    k, tests = len(spec.conjuncts), tests_of(spec)
    number = lambda c, name: F.col(c).cast("double").alias(name)
    rows = df.select(F.floor(F.col(place) / delta).cast("long").alias("block"), F.col(place).cast("long").alias("g"), *[number(c.left, f"p{i}") for i, c in enumerate(spec.conjuncts)], *[number(c.right, f"v{i}") for i, c in enumerate(spec.conjuncts)])
    names = ["probe_id", "pred_no", "bucket", "bits"]

    def run(table: pa.Table) -> pa.Table:
        t = table.sort_by("g")
        g = t.column("g").to_numpy()
        out: list[list] = [[], [], [], []]
        for i, test in enumerate(tests):
            p, v = t.column(f"p{i}"), t.column(f"v{i}")
            known_p, known_v = p.is_valid().to_numpy(), v.is_valid().to_numpy()
            p, v = p.fill_null(0.0).to_numpy(), v.fill_null(0.0).to_numpy()
            block = Block(np.arange(len(g)), [(v, known_v)])
            a, b = run_of(block.sorted[0], p, test)
            for j in np.flatnonzero(known_p).tolist():
                order = block.orders[0]
                hit = np.concatenate([order[: a[j]], order[b[j] :]]) if test[1:] == ("!=",) else order[a[j] : b[j]]
                at = block.ids[hit]
                spot = g[at[at < j]] % delta
                for bucket in np.unique(spot // BUCKET).tolist():
                    bits = np.zeros(BUCKET, np.uint8)
                    bits[spot[spot // BUCKET == bucket] % BUCKET] = 1
                    for column, x in zip(out, (int(g[j]), i, bucket, np.packbits(bits, bitorder="little").tobytes())):
                        column.append(x)
        return pa.table([pa.array(x, kind) for x, kind in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.binary()))], names)

    return rows.groupBy("block").applyInArrow(run, "probe_id long, pred_no int, bucket long, bits binary")


def and_stage(partials: DataFrame, k: int) -> DataFrame:
    """(probe_id, bucket, bits): partial bitmaps of one tuple meet under its id.

    A missing partial means that a conjunct holds nowhere, so only complete groups remain.
    """
    met = partials.groupBy("probe_id", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.countDistinct("pred_no").alias("k"))
    return met.where(F.col("k") == k).drop("k")


def matches_of(bitmaps: DataFrame) -> DataFrame:
    return bitmaps.groupBy("probe_id").agg(F.sum(F.bitmap_count("bits")).alias("n_matches"))


def arrivals(df: DataFrame, lanes: int, per_second: int, base_us: int = 2000, step_us: int = 40, place: str = "seq") -> DataFrame:
    """Arrival times of both partials of each tuple at the AND stage: (lane, src, slow, at_us).

    The fast one comes as the tuple enters, the slow one after a base delay and a jitter that
    depends on the tuple number alone.
    """
    enter = F.floor(F.col(place) * 1_000_000 / per_second).cast("long")
    late = enter + base_us + (F.col(place) * 7919 % 1000) * step_us
    lane = (F.col(place) % lanes).cast("long").alias("lane")
    fast = df.select(lane, F.col(place).alias("src"), F.lit(0).alias("slow"), enter.alias("at_us"))
    return fast.unionByName(df.select(lane, F.col(place).alias("src"), F.lit(1).alias("slow"), late.cast("long").alias("at_us")))


def and_stage_unsafe(arrived: DataFrame) -> DataFrame:
    """(probe_id, correct): with one slot for each lane, whether the slot still holds the tuple when its slow partial comes."""
    rows = arrived.withColumn("part", F.floor(F.col("at_us") / SPAN_US))
    order = W.partitionBy("lane", "part").orderBy("at_us", "slow", "src").rowsBetween(W.unboundedPreceding, 0)
    fast = F.when(F.col("slow") == 0, F.col("src"))
    # Each span of time hands on what its lanes' slots hold at its end.
    ends = rows.groupBy("lane", "part").agg(F.max(F.when(F.col("slow") == 0, F.struct("at_us", "src")))["src"].alias("left_"))
    before = W.partitionBy("lane").orderBy("part").rowsBetween(W.unboundedPreceding, -1)
    held = ends.select("lane", "part", F.last("left_", ignorenulls=True).over(before).alias("held"))
    slot = F.coalesce(F.last(fast, ignorenulls=True).over(order), "held")
    return rows.join(held, ["lane", "part"]).withColumn("slot", slot).where("slow = 1").select(F.col("src").alias("probe_id"), F.coalesce(F.col("slot") == F.col("src"), F.lit(False)).alias("correct"))


def and_stage_keyed(arrived: DataFrame) -> DataFrame:
    """(probe_id, correct): partials kept under the tuple's own id can't be mixed up."""
    return arrived.groupBy("src").agg((F.countDistinct("slow") == 2).alias("correct")).withColumnRenamed("src", "probe_id")
