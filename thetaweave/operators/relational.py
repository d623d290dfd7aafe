"""Joins, aggregates, windows and set operations around the methods."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from thetaweave.spec import JoinSpec


def theta_join(left: DataFrame, right: DataFrame, spec: JoinSpec, how: str = "inner") -> DataFrame:
    """Any join type on conjuncts; l and r hold the whole rows of each side."""
    a, b = left.select(F.struct("*").alias("l")), right.select(F.struct("*").alias("r"))
    return a.join(b, spec.holds("l", "r"), how)


def equi_residual_join(left: DataFrame, right: DataFrame, keys: list[str], residual, hint: str | None = None) -> DataFrame:
    """Equality on keys, residual(l, r) on the structs; hint: broadcast, merge or shuffle_hash."""
    a = left.select(*keys, F.struct("*").alias("l"))
    b = right.select(*keys, F.struct("*").alias("r"))
    return a.join(b.hint(hint) if hint else b, keys).where(residual(F.col("l"), F.col("r")))


def band_grid_join(left: DataFrame, right: DataFrame, bands: list[tuple[str, float]], keys: list[str] | None = None) -> DataFrame:
    """Pairs whose fields all differ by less than their widths: equality on grid cells, the left side in its neighbour cells."""
    keys = keys or []
    a, b = left.select(*keys, F.struct("*").alias("l")), right.select(*keys, F.struct("*").alias("r"))
    for i, (field, width) in enumerate(bands):
        cell = lambda s: F.floor(F.col(f"{s}.{field}") / width)  # noqa: B023, E731
        a = a.withColumn(f"c{i}", F.explode(F.sequence(cell("l") - 1, cell("l") + 1)))
        b = b.withColumn(f"c{i}", cell("r"))
    near = F.lit(True)
    for field, width in bands:
        near = near & (F.abs(F.col(f"l.{field}") - F.col(f"r.{field}")) < width)
    return a.join(b, [*keys, *[f"c{i}" for i in range(len(bands))]]).where(near).select("l", "r")


def interval_join(left: DataFrame, right: DataFrame, lo: int, hi: int) -> DataFrame:
    """Pairs with r.ts in [l.ts + lo, l.ts + hi] seconds, by time buckets of the interval's length."""
    size = max(1, hi - lo) * 1_000_000
    at = lambda c: F.unix_micros(c)
    a = left.select(F.struct("*").alias("l")).withColumn("b", F.explode(F.sequence(F.floor((at("l.ts") + lo * 1_000_000) / size), F.floor((at("l.ts") + hi * 1_000_000) / size))))
    b = right.select(F.struct("*").alias("r")).withColumn("b", F.floor(at("r.ts") / size))
    gap = at("r.ts") - at("l.ts")
    return a.join(b, "b").where((gap >= lo * 1_000_000) & (gap <= hi * 1_000_000)).select("l", "r")


def as_of_join(left: DataFrame, right: DataFrame, on: str, by: list[str], value: str, ident: str = "seq") -> DataFrame:
    """(left ident, value): the last right value at or before each left row, within `by`."""
    a = left.select(*by, F.col(on).alias("o"), F.lit(1).alias("left_"), F.col(ident).alias("i"), F.lit(None).cast(right.schema[value].dataType).alias("x"))
    b = right.select(*by, F.col(on).alias("o"), F.lit(0).alias("left_"), F.col(ident).alias("i"), F.col(value).alias("x"))
    order = W.partitionBy(*by).orderBy("o", "left_", "i").rowsBetween(W.unboundedPreceding, 0)
    return a.unionByName(b).withColumn("x", F.last("x", ignorenulls=True).over(order)).where("left_ = 1").select(F.col("i").alias(ident), F.col("x").alias(value))


def semi_inequality(counts: DataFrame) -> DataFrame:
    """Ids of tuples with a match, from the counts of any window join."""
    return counts.where("n_matches > 0").select("probe_id")


def anti_inequality(counts: DataFrame) -> DataFrame:
    return counts.where("n_matches = 0").select("probe_id")


def top_k_matches(pairs: DataFrame, k: int, order: list) -> DataFrame:
    """The k best matches of each probe."""
    return pairs.withColumn("rank", F.row_number().over(W.partitionBy("probe_id").orderBy(*order)).cast("long")).where(F.col("rank") <= k)


def latest_greater(df: DataFrame, key: str, value: str, k: int, wanted: str, order: str = "seq") -> DataFrame:
    """(probe_id, match_id): for each row with `wanted` (a SQL condition), the k latest rows before it of the same key with a greater value.

    Rows of a key leave a linked list in order of value, the least first: what stands before a row when its turn comes
    is all that is greater and earlier, the latest next to it.  One sort and one step for each row.
    """
    rows = df.select(F.col(key).alias("_key"), F.col(value).alias("_v"), F.col(order).cast("long").alias("_at"), F.coalesce(F.expr(wanted), F.lit(False)).alias("_want"))

    def run(table: pa.Table) -> pa.Table:
        at, v, want = (table.column(c).to_numpy(zero_copy_only=False) for c in ("_at", "_v", "_want"))
        by = np.argsort(at, kind="stable")
        at, want = at[by], want[by].tolist()
        n = len(at)
        before, after = list(range(-1, n - 1)), list(range(1, n + 1))
        probe, match = [], []
        for i in np.argsort(v[by], kind="stable").tolist():  # equal values by arrival; NaN is the greatest
            a, b = before[i], after[i]
            if want[i]:
                j = a
                for _ in range(k):
                    if j < 0:
                        break
                    probe.append(i)
                    match.append(j)
                    j = before[j]
            if a >= 0:
                after[a] = b
            if b < n:
                before[b] = a
        return pa.table({"probe_id": at[np.array(probe, np.int64)], "match_id": at[np.array(match, np.int64)]})

    return rows.where("_key is not null and _v is not null").groupBy("_key").applyInArrow(run, "probe_id long, match_id long")


def distinct_partners(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("probe_id").agg(F.countDistinct("match_id").alias("n_partners"))


def approximate_partners(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("probe_id").agg(F.approx_count_distinct("match_id").alias("n_partners"))


def report_cube(pairs: DataFrame, dims: list[str]) -> DataFrame:
    """Matches by all combinations of dims, with subtotals."""
    return pairs.cube(*dims).agg(F.grouping_id().cast("long").alias("level"), F.count("*").alias("n"))


def report_rollup(pairs: DataFrame, dims: list[str]) -> DataFrame:
    return pairs.rollup(*dims).agg(F.grouping_id().cast("long").alias("level"), F.count("*").alias("n"))


def slide_report(counts: DataFrame, slide: int) -> DataFrame:
    """By slide: matches, rank among slides, running total, change to the slide before."""
    per = counts.groupBy(F.floor(F.col("probe_id") / slide).cast("long").alias("slide")).agg(F.sum("n_matches").alias("n"))
    order = W.orderBy("slide")
    return per.select("slide", "n", F.rank().over(W.orderBy(F.desc("n"))).cast("long").alias("rank"), F.sum("n").over(order.rowsBetween(W.unboundedPreceding, 0)).cast("long").alias("running"), (F.col("n") - F.lag("n").over(order)).alias("change"))


def answer_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of either answer that the other lacks, with multiplicity; empty if both are the same."""
    return a.exceptAll(b).withColumn("only_in", F.lit("first")).unionByName(b.exceptAll(a).withColumn("only_in", F.lit("second")))


def common_pairs(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersectAll(b)


def hopping(df: DataFrame, length: int, slide: int) -> DataFrame:
    """A copy of each row for every window instance that holds it."""
    return df.withColumn("window_start", F.window("ts", f"{length} seconds", f"{slide} seconds").start)


def tumbling(df: DataFrame, length: int) -> DataFrame:
    return df.withColumn("window_start", F.window("ts", f"{length} seconds").start)


def sessions(df: DataFrame, gap: int, key: str) -> DataFrame:
    """Sessions of a key: start, end (last row plus gap), rows."""
    return df.groupBy(key, F.session_window("ts", f"{gap} seconds").alias("s")).agg(F.count("*").alias("n")).select(key, F.col("s.start").alias("start"), F.col("s.end").alias("stop"), "n")


def late_split(df: DataFrame, delay: int, by: str, order: str = "seq") -> DataFrame:
    """Adds late: whether a row's time is behind the greatest time seen before it, in order of arrival within `by`, by more than delay."""
    seen = F.max("ts").over(W.partitionBy(by).orderBy(order).rowsBetween(W.unboundedPreceding, -1))
    return df.withColumn("late", F.coalesce(F.unix_micros(seen) - F.unix_micros("ts") > delay * 1_000_000, F.lit(False)))


def dedupe(df: DataFrame, keys: list[str], delay: str | None = None) -> DataFrame:
    """The first copy of each id; on streams within the watermark."""
    return df.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys) if delay else df.dropDuplicates(keys)


def sample_bounds(df: DataFrame, col: str, parts: int) -> list:
    """Range borders that cut df into parts of near-equal rows."""
    return df.agg(F.percentile_approx(col, [i / parts for i in range(1, parts)], 10_000)).first()[0]
