"""A total order over a table with exact ranks and prefix sums, without a one-task window.

Rows are dealt by range, the dealing is written down once, and each range adds only its
totals to a small table whose running sum gives every range its offset.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from thetaweave.llm.store import materialize


def ranged(df: DataFrame, order: list[str], name: str) -> DataFrame:
    """df in ranges of `order`, written once, with the range number in `_part`.

    The write fixes the range borders: whatever reads it later sees the same parts, even if an
    executor is lost between the reads.  Rows equal in `order` are told apart by `_tie`, a row number
    that the scan gives unless df brings one, so one often repeated row can't fill a range.  Small
    neighbouring ranges are joined at run time.
    """
    tied = df if "_tie" in df.columns else df.withColumn("_tie", F.monotonically_increasing_id())
    dealt = tied.repartitionByRange(*[F.col(c).asc_nulls_last() for c in order], F.col("_tie"))
    return materialize(dealt.withColumn("_part", F.spark_partition_id()), name)


def with_offsets(parts: DataFrame, order: list[str], sums: dict[str, str], by: list[str], facts: DataFrame | None = None) -> DataFrame:
    """Adds, for each name of `sums`, the sum of its column over all earlier rows of the same `by`.

    A window runs inside one range; the offsets come from one row for each range and key.
    facts: one row for each `by`, whose other columns are added too.  They travel with the offsets, so
    a key with many rows meets them range by range.
    """
    totals = parts.groupBy("_part", *by).agg(*[F.sum(c).alias(f"_t_{k}") for k, c in sums.items()])
    ahead = W.partitionBy(*by).orderBy("_part").rowsBetween(W.unboundedPreceding, -1)
    offsets = totals.select(F.col("_part").alias("_p"), *[F.col(b).alias(f"_k_{b}") for b in by], *[F.coalesce(F.sum(f"_t_{k}").over(ahead), F.lit(0)).alias(f"_o_{k}") for k in sums])
    if facts is not None:
        named = facts.withColumnsRenamed({b: f"_f_{b}" for b in by})
        same = [F.col(f"_k_{b}").eqNullSafe(F.col(f"_f_{b}")) for b in by]
        offsets = offsets.join(named, same, "left").drop(*[f"_f_{b}" for b in by])
    inside = W.partitionBy("_part", *by).orderBy(*[F.col(c).asc_nulls_last() for c in order], "_tie").rowsBetween(W.unboundedPreceding, -1)
    local = parts.select("*", *[F.coalesce(F.sum(c).over(inside), F.lit(0)).alias(f"_l_{k}") for k, c in sums.items()])
    on = F.col("_part") == F.col("_p")
    for b in by:
        on = on & F.col(b).eqNullSafe(F.col(f"_k_{b}"))
    joined = local.join(offsets, on, "left")
    for k in sums:
        joined = joined.withColumn(k, F.col(f"_l_{k}") + F.col(f"_o_{k}"))
    return joined.drop("_p", *[f"_k_{b}" for b in by], *[f"_{x}_{k}" for k in sums for x in "lo"])
