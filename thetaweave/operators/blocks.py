"""Frozen blocks: permutation and offset arrays, block rows, the live catalogue, eviction.

`permutation_array` and `offset_array` are DataFrame forms over window functions, one partition
for each block; `build_blocks` makes whole block rows with the numpy kernel, for storing.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from thetaweave.functions.kernels import MutableRun, bracketed, offsets, permutation

PARTS = ("perm_left", "perm_right", "offset_a", "offset_b")


def permutation_array(df: DataFrame, delta: int, a: str, b: str, place: str = "seq") -> DataFrame:
    """(block_id, pos_b, pos_a): for every tuple in order of b, its rank in order of a; ties by arrival, from 1."""
    block = F.floor(F.col(place) / delta).cast("long").alias("block_id")
    rank = lambda c: F.row_number().over(W.partitionBy("block_id").orderBy(c, place)).cast("long")
    return df.select(block, place, a, b).where(F.col(a).isNotNull() & F.col(b).isNotNull()).select("block_id", rank(b).alias("pos_b"), rank(a).alias("pos_a"))


def offset_array(left: DataFrame, right: DataFrame, delta: int, field: str, upper: bool = False, place: str = "seq") -> DataFrame:
    """(block_id, pos, off): for every left tuple of a block in order of field, its place among the right ones.

    Lower: one more than the number of right values below; upper: than those not above.  One
    merged order of both sides and a running count, as both sides of a block are sorted together.
    """
    one = lambda df, side: df.where(F.col(field).isNotNull()).select(F.floor(F.col(place) / delta).cast("long").alias("block_id"), F.col(field).alias("x"), F.col(place).alias("g"), F.lit(side).alias("right"))
    both = one(left, 0).unionByName(one(right, 1))
    turn = F.desc("right") if upper else F.asc("right")
    merged = W.partitionBy("block_id").orderBy("x", turn, "g").rowsBetween(W.unboundedPreceding, 0)
    counted = both.withColumn("off", F.sum("right").over(merged) + 1).where("right = 0")
    return counted.select("block_id", F.row_number().over(W.partitionBy("block_id").orderBy("x", "g")).cast("long").alias("pos"), F.col("off").cast("long").alias("off"))


def build_blocks(df: DataFrame, delta: int, a: str, b: str, lanes: int, place: str = "seq") -> DataFrame:
    """One row for each merge interval: sorted columns, permutation, zone borders, and its lane."""
    schema = "block_id long, lane int, seq_lo long, seq_hi long, n_rows long, ids array<long>, v1 array<double>, v2 array<double>, perm array<int>, min1 double, max1 double, min2 double, max2 double"
    rows = df.select(F.floor(F.col(place) / delta).cast("long").alias("block_id"), F.col(place).alias("g"), F.col(a).cast("double").alias("x"), F.col(b).cast("double").alias("y"))

    def freeze(table: pa.Table) -> pa.Table:
        t = table.sort_by("g")
        block = t.column("block_id")[0].as_py()
        known = t.filter(pa.compute.and_(t.column("x").is_valid(), t.column("y").is_valid()))
        g, x, y = (known.column(c).to_numpy() for c in ("g", "x", "y"))
        order_x, order_y = np.argsort(x, kind="stable"), np.argsort(y, kind="stable")
        edge = lambda v, k: float(v[k]) if len(v) else None
        return pa.table({
            "block_id": [block], "lane": pa.array([block % lanes], pa.int32()), "seq_lo": [block * delta], "seq_hi": [block * delta + delta], "n_rows": [t.num_rows],
            "ids": pa.array([g[order_x]], pa.list_(pa.int64())), "v1": pa.array([x[order_x]], pa.list_(pa.float64())), "v2": pa.array([y[order_y]], pa.list_(pa.float64())),
            "perm": pa.array([permutation(order_x, order_y).astype(np.int32)], pa.list_(pa.int32())),
            "min1": pa.array([edge(x[order_x], 0)], pa.float64()), "max1": pa.array([edge(x[order_x], -1)], pa.float64()), "min2": pa.array([edge(y[order_y], 0)], pa.float64()), "max2": pa.array([edge(y[order_y], -1)], pa.float64()),
        })

    return rows.groupBy("block_id").applyInArrow(freeze, schema)


def catalog(df: DataFrame, delta: int, a: str, b: str, lanes: int, place: str = "seq") -> DataFrame:
    """Block rows without their arrays: id, lane, range of places, rows, zone borders."""
    rows = df.select(F.floor(F.col(place) / delta).cast("long").alias("block_id"), F.col(a).cast("double").alias("x"), F.col(b).cast("double").alias("y"))
    return rows.groupBy("block_id").agg(F.count("*").alias("n_rows"), F.min("x").alias("min1"), F.max("x").alias("max1"), F.min("y").alias("min2"), F.max("y").alias("max2")).select(
        "block_id", (F.col("block_id") % lanes).cast("long").alias("lane"), (F.col("block_id") * delta).alias("seq_lo"), (F.col("block_id") * delta + delta).alias("seq_hi"), (F.col("n_rows") == delta).alias("frozen"), "n_rows", "min1", "max1", "min2", "max2")


def evict(blocks: DataFrame, lo: int) -> DataFrame:
    """Drops whole blocks that end at or before the first live place."""
    return blocks.where(F.col("seq_hi") > lo)


def live_blocks(probes: DataFrame) -> DataFrame:
    """(probe_id, n_blocks, oldest): frozen blocks that each probe (seq, b_lo, b_cur) visits."""
    return probes.select(F.col("seq").alias("probe_id"), (F.col("b_cur") - F.col("b_lo")).cast("long").alias("n_blocks"), F.col("b_lo").alias("oldest"))


def envelopes(parts: DataFrame, expected: int = len(PARTS)) -> DataFrame:
    """Block envelopes from (block_id, part): a block may be linked only when all its arrays are there."""
    return parts.groupBy("block_id").agg(F.countDistinct("part").alias("n_parts")).withColumn("complete", F.col("n_parts") == expected)


def assemble(parts: DataFrame, expected: int = len(PARTS)) -> DataFrame:
    """(block_id, arrays by part) of complete blocks from (block_id, part, data)."""
    packed = parts.groupBy("block_id").agg(F.map_from_entries(F.collect_set(F.struct("part", "data"))).alias("arrays"))
    return packed.where(F.size("arrays") == expected)


def lanes_of(df: DataFrame, window_length: int, slide: int, delta: int, lanes: int, policy: str, place: str = "seq") -> DataFrame:
    """(block_id, lane): where each block is kept; slot reuse has one lane for each slide of the window."""
    blocks = df.select(F.floor(F.col(place) / delta).cast("long").alias("block_id")).distinct()
    if policy == "slot":
        lane = F.floor(F.col("block_id") * delta / slide) % (window_length // slide)
    else:
        lane = F.col("block_id") % lanes
    return blocks.select("block_id", lane.cast("long").alias("lane"))


def offset_search(left: DataFrame, right: DataFrame, delta: int, field: str, place: str = "seq") -> DataFrame:
    """(probe_id, below): for every left tuple, how many right values of the interval before its own are smaller.

    The search in the right block starts from the offsets of the tuple's neighbours among the left
    tuples of that interval, and is refined between them.
    """
    block = F.floor(F.col(place) / delta).cast("long")
    x = F.col(field).cast("double").alias("x")
    probes = left.select((block - 1).alias("b"), F.col(place).alias("g"), x, F.lit(2).alias("role"))
    stored = left.select(block.alias("b"), F.col(place).alias("g"), x, F.lit(0).alias("role")).unionByName(right.select(block.alias("b"), F.col(place).alias("g"), x, F.lit(1).alias("role")))

    def search(t: pa.Table) -> pa.Table:
        role, v, g = (t.column(c).to_numpy() for c in ("role", "x", "g"))
        own, other = np.sort(v[role == 0]), np.sort(v[role == 1])
        at = role == 2
        return pa.table({"probe_id": g[at], "below": bracketed(own, offsets(own, other), other, v[at]).astype(np.int64)})

    return probes.unionByName(stored).where("x is not null").groupBy("b").applyInArrow(search, "probe_id long, below long")


def mutable_ranges(df: DataFrame, delta: int, field: str, op: str, place: str = "seq", step: int = 64) -> DataFrame:
    """(probe_id, n, s): for every tuple, the earlier ones of its open interval whose field satisfies `its own op theirs`.

    The interval's index takes insertions as sorted runs of doubling size; a tuple searches every run
    that was there before it, and the few since the last insertion directly.
    """
    rows = df.where(F.col(field).isNotNull()).select(F.floor(F.col(place) / delta).cast("long").alias("block"), F.col(place).cast("long").alias("g"), F.col(field).cast("double").alias("x"))

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("g")
        g, x = t.column("g").to_numpy(), t.column("x").to_numpy()
        index, n, s = MutableRun(), np.zeros(len(g), np.int64), np.zeros(len(g), np.int64)
        for lo in range(0, len(g), step):
            hi = min(lo + step, len(g))
            last = MutableRun()
            for j in range(lo, hi):
                hit = np.concatenate([index.range(op, x[j]), last.range(op, x[j])])
                n[j], s[j] = len(hit), int(hit.sum())
                last.insert(x[j : j + 1], g[j : j + 1])
            index.insert(x[lo:hi], g[lo:hi])
        return pa.table({"probe_id": g, "n": n, "s": s})

    return rows.groupBy("block").applyInArrow(run, "probe_id long, n long, s long")
