"""The router: arrival numbers, opposing counts, live ranges, fan-out and partitioners."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from thetaweave.sources.tables import shared_folder
from thetaweave.spec import CountWindow, TierConfig, TimeWindow


def _ranged(df: DataFrame, order: list[str]) -> DataFrame:
    """df in ranges of `order`, written once so that later reads see the same ranges (`_part`)."""
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    path = shared_folder(spark)
    dealt = df.repartitionByRange(n, *order).withColumn("_part", F.spark_partition_id())
    dealt.write.parquet(path)
    return spark.read.schema(dealt.schema).parquet(path)


def assign_arrival(df: DataFrame, order: list[str], by: list[str] | None = None, name: str = "seq") -> DataFrame:
    """Dense arrival numbers from 0 in the given order (within `by`, if given), ties broken by the later columns.

    Ranges are numbered inside; each range adds one row of counts, whose running sum gives
    the number that a range begins with.  No window spans the table.
    """
    by = by or []
    parts = _ranged(df, [*by, *order])
    counts = parts.groupBy("_part", *by).agg(F.count("*").alias("_n"))
    ahead = W.partitionBy(*by).orderBy("_part").rowsBetween(W.unboundedPreceding, -1)
    base = counts.select(F.col("_part").alias("_p"), *[F.col(b).alias(f"_b_{b}") for b in by], F.coalesce(F.sum("_n").over(ahead), F.lit(0)).alias("_base"))
    inside = W.partitionBy("_part", *by).orderBy(*order)
    numbered = parts.withColumn("_i", F.row_number().over(inside))
    on = F.col("_part") == F.col("_p")
    for b in by:
        on = on & F.col(b).eqNullSafe(F.col(f"_b_{b}"))
    joined = numbered.join(base, on)
    return joined.withColumn(name, (F.col("_base") + F.col("_i") - 1).cast("long")).drop("_part", "_p", "_i", "_base", *[f"_b_{b}" for b in by])


def side_column(side):
    """A side given as a column or as a SQL expression."""
    return (F.expr(side) if isinstance(side, str) else side).cast("int")


def two_streams(df: DataFrame, side, g: str = "seq") -> DataFrame:
    """Adds side (0 or 1), own (arrival number inside the side) and n (opposing tuples that came before).

    df has a dense global arrival number g; the counts come from totals of blocks of it.
    """
    block = 1 << 18
    sided = df.withColumn("side", side_column(side)).where("side is not null").withColumn("_blk", F.floor(F.col(g) / block))
    totals = sided.groupBy("_blk").agg(*[F.sum((F.col("side") == s).cast("long")).alias(f"_t{s}") for s in (0, 1)])
    ahead = W.orderBy("_blk").rowsBetween(W.unboundedPreceding, -1)
    base = totals.select(F.col("_blk").alias("_b"), *[F.coalesce(F.sum(f"_t{s}").over(ahead), F.lit(0)).alias(f"_base{s}") for s in (0, 1)])
    inside = W.partitionBy("_blk").orderBy(g).rowsBetween(W.unboundedPreceding, -1)
    local = sided.select("*", *[F.coalesce(F.sum((F.col("side") == s).cast("long")).over(inside), F.lit(0)).alias(f"_l{s}") for s in (0, 1)])
    joined = local.join(base, F.col("_blk") == F.col("_b"))
    seen = [F.col(f"_l{s}") + F.col(f"_base{s}") for s in (0, 1)]
    mine = F.col("side") == 0
    return joined.withColumns({"own": F.when(mine, seen[0]).otherwise(seen[1]), "n": F.when(mine, seen[1]).otherwise(seen[0])}).drop("_blk", "_b", "_l0", "_l1", "_base0", "_base1")


STAMPED = "stamped"  # as a side: df comes from stamped_streams


def stamped_streams(df: DataFrame, side) -> DataFrame:
    """two_streams(), written once for several joins."""
    path, both = shared_folder(df.sparkSession), two_streams(df, side)
    both.write.parquet(path)
    return df.sparkSession.read.schema(both.schema).parquet(path)


def live_range(df: DataFrame, window, tiers: TierConfig, n: str = "n") -> DataFrame:
    """Adds lo (first live place of the opposing stream), b_lo and b_cur (live blocks).

    For count windows places are arrival numbers; for time windows they are slices of delta
    seconds since the epoch, and lo is the first live slice.
    """
    delta = tiers.width(window)
    if isinstance(window, TimeWindow):
        now = F.floor(F.unix_micros("ts") / (1_000_000 * delta))
        if tiers.evict == "slide":
            lo = (F.floor(F.unix_micros("ts") / (1_000_000 * window.slide)) - (window.length // window.slide - 1)) * (window.slide // delta)
        else:
            lo = now - (window.length // delta - 1)
        return df.withColumns({"lo": F.lit(0).cast("long"), "b_lo": lo.cast("long"), "b_cur": now.cast("long")})
    grain = {"slide": window.slide, "delta": delta}.get(tiers.evict)
    lo = F.col(n) - window.length if grain is None else (F.floor(F.col(n) / grain) - (window.length // grain - 1)) * grain
    lo = F.greatest(lo, F.lit(0)).cast("long")
    return df.withColumns({"lo": lo}).withColumns({"b_lo": F.floor(F.col("lo") / delta).cast("long"), "b_cur": F.floor(F.col(n) / delta).cast("long")})


def block_of(window, tiers: TierConfig, place: str = "own"):
    """The merge interval that a stored tuple belongs to."""
    delta = tiers.width(window)
    if isinstance(window, CountWindow):
        return F.floor(F.col(place) / delta).cast("long")
    return F.floor(F.unix_micros("ts") / (1_000_000 * delta)).cast("long")


def fan_out(df: DataFrame, lanes: int, place: str = "seq", delta: int = 1) -> DataFrame:
    """Every tuple as a probe on all lanes and as an insertion on the lane of its block."""
    probes = df.withColumns({"lane": F.explode(F.sequence(F.lit(0), F.lit(lanes - 1))), "role": F.lit("probe")})
    stores = df.withColumns({"lane": (F.floor(F.col(place) / delta) % lanes).cast("int"), "role": F.lit("insert")})
    return probes.unionByName(stores)


# The four ways tuples travel between stages.


def hash_to(df: DataFrame, key: str, n: int) -> DataFrame:
    """Partial results of one tuple meet in one place."""
    return df.repartition(n, key)


def deal(df: DataFrame, n: int) -> DataFrame:
    """Round robin."""
    return df.repartition(n)


def direct(df: DataFrame, place: str, lanes: int) -> DataFrame:
    """A block goes to the lane of its number: the partition's number is the lane's."""
    return df.repartitionById(lanes, (F.col(place) % lanes).cast("int"))


def broadcast_to(df: DataFrame, lanes: int) -> DataFrame:
    """A copy of each tuple for every lane."""
    return df.withColumn("lane", F.explode(F.sequence(F.lit(0), F.lit(lanes - 1))))


def placement(df: DataFrame, kind: str, lanes: int, place: str = "seq") -> DataFrame:
    """(kind, n, spread): tuples after one of the four ways, and the number of partitions (or, dealt directly, of
    lanes that are spread over several) that the tuples of one place reach at most."""
    moved = {"hash": lambda: hash_to(df, place, lanes), "round_robin": lambda: deal(df, lanes), "direct": lambda: direct(df, place, lanes), "broadcast": lambda: broadcast_to(df, lanes)}[kind]()
    spot = F.col("lane") if kind == "broadcast" else F.spark_partition_id()
    key = F.col(place) % lanes if kind == "direct" else F.col(place)
    seen = moved.select(key.alias("key"), spot.alias("spot")).groupBy("key").agg(F.count("*").alias("c"), F.countDistinct("spot").alias("d"))
    return seen.agg(F.sum("c").alias("n"), F.max("d").alias("spread")).select(F.lit(kind).alias("kind"), "n", "spread")


def position_among(df: DataFrame, value: str, borders: DataFrame, upto: bool = False, name: str = "pos") -> DataFrame:
    """Adds the number of borders (a column `border`) under df's value (upto: not above it); NULL and NaN values drop out.

    Both are dealt by ranges of the value once; each range counts its own borders, and the counts of the
    ranges before come as a running sum of one row for each.
    """
    columns = df.columns
    one = df.where(F.col(value).isNotNull() & ~F.isnan(F.col(value).cast("double"))).select(F.col(value).cast("double").alias("_v"), F.lit(1 if upto else 0).alias("_turn"), F.struct(*columns).alias("_row"))
    two = borders.select(F.col("border").cast("double").alias("_v"), F.lit(0 if upto else 1).alias("_turn"), F.lit(None).cast(one.schema["_row"].dataType).alias("_row"))
    parts = _ranged(one.unionByName(two), ["_v"])
    ahead = W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)
    base = parts.groupBy("_part").agg(F.count(F.when(F.col("_row").isNull(), 1)).alias("_n")).select(F.col("_part").alias("_p"), F.coalesce(F.sum("_n").over(ahead), F.lit(0)).alias("_base"))
    inside = W.partitionBy("_part").orderBy("_v", "_turn").rowsBetween(W.unboundedPreceding, 0)
    counted = parts.withColumn("_i", F.count(F.when(F.col("_row").isNull(), 1)).over(inside)).where("_row is not null")
    return counted.join(base, F.col("_part") == F.col("_p")).select("_row.*", (F.col("_base") + F.col("_i")).cast("long").alias(name))


def split_at_merge(df: DataFrame, delta: int, batch: str, place: str = "seq") -> DataFrame:
    """Adds piece and queued: a batch is cut where merge intervals end.

    Tuples behind the first cut of their batch wait until the interval before them is frozen, and
    then probe the new block: they are the queue of that merge.
    """
    piece = F.floor(F.col(place) / delta).cast("long")
    first = F.min("piece").over(W.partitionBy(batch))
    return df.withColumn("piece", piece).withColumn("queued", F.col("piece") > first)
