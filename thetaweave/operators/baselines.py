"""Baselines: batch joins, nested-loop partitionings, hash join, and index designs by method name."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.operators.router import block_of, live_range, position_among, two_streams
from thetaweave.operators.two_tier import two_tier_join, visit
from thetaweave.spec import CountWindow, JoinSpec, TierConfig

BROADCAST_BYTES = 64 << 20
ROW_BYTES = 64
LEAST_ROWS = 1024  # of a block of broadcast probes

# Index designs differ in the kernel alone; the plan around it is that of the two-tier join.
INDEX_METHODS = {"btree_window": "btree", "hash_intersect": "hash", "packed_tree_bits": "packed_bits", "packed_tree_hash": "packed_hash", "chain_index": "chain", "partitioned_merge_tree": "merge_tree", "bit_array": "bits", "permutation_bits": "permutation_bits", "permutation_offsets": "permutation_offsets"}


def index_join(name: str, df: DataFrame, spec: JoinSpec, window, tiers: TierConfig | None = None, **kw) -> DataFrame:
    """A window join with the named index design.

    The single tree is one index as long as a window of counts, of which a probe sees the live part; the
    others keep the merge interval.
    """
    tiers = (tiers or TierConfig()).but(method=INDEX_METHODS[name])
    if name == "btree_window" and isinstance(window, CountWindow):
        tiers = tiers.but(delta="window")
    return two_tier_join(df, spec, window, tiers, **kw)


def ie_join(left: DataFrame, right: DataFrame, spec: JoinSpec, block_rows: int = 1 << 16, method: str = "permutation", output: str = "counts") -> DataFrame:
    """Batch inequality join of two fixed relations with a long `id` each, through permutation arrays.

    Counts need one probe and one stored tuple for each class of equal operands: a stored one brings the number
    and the id sum of its members.  The right side is cut into blocks of equal rows by the first field; a left tuple
    visits only blocks whose zone of that field can hold a match.
    """
    from thetaweave.sources.tables import shared_folder

    first = spec.conjuncts[0]
    members = left
    if output == "counts":
        left, right = _classes(left, [c.left for c in spec.conjuncts]), _classes(right, [c.right for c in spec.conjuncts])
        path = shared_folder(right.sparkSession)
        right.write.parquet(path)
        right = right.sparkSession.read.schema(right.schema).parquet(path)
    n = right.count()
    blocks = max(1, -(-n // block_rows))
    ranged = right.repartitionByRange(blocks, F.col(first.right)).withColumn("block", F.spark_partition_id().cast("long"))
    path = shared_folder(right.sparkSession)
    ranged.write.parquet(path)
    stored = right.sparkSession.read.schema(ranged.schema).parquet(path)
    # A range of values is a range of blocks: how many blocks lie wholly below a left value gives its ends.
    zones = stored.where(F.col(first.right).isNotNull()).groupBy("block").agg(F.min(first.right).cast("double").alias("lo_v"), F.max(first.right).cast("double").alias("hi_v"))
    tops, feet = zones.select(F.col("hi_v").alias("border")), zones.select(F.col("lo_v").alias("border"))
    narrow = left.select("id", *[F.col(c.left).cast("double").alias(f"p{i}") for i, c in enumerate(spec.conjuncts)])
    known = narrow.where(F.col("p0").isNotNull())
    least, most = zones.agg(F.min("block"), F.max("block")).first()
    least, most = (least, most) if least is not None else (0, -1)
    first_, last_ = F.lit(least).cast("long"), F.lit(most).cast("long")
    op = getattr(first, "op", "band")
    if op == "!=":
        zoned = known.withColumns({"b_lo": first_, "b_cur": last_})
    elif op in ("<", "<="):  # blocks with a greater value
        zoned = position_among(known, "p0", tops, upto=op == "<").withColumns({"b_lo": F.col("pos") + least, "b_cur": last_})
    elif op in (">", ">="):
        zoned = position_among(known, "p0", feet, upto=op == ">=").withColumns({"b_lo": first_, "b_cur": F.col("pos") - 1 + least})
    else:
        width = first.width * (1 + 1e-9) if op == "band" else 0.0  # wider by the rounding of a difference
        low = position_among(known.withColumn("at", F.col("p0") - width), "at", tops, upto=False, name="below")
        zoned = position_among(low.withColumn("at", F.col("p0") + width), "at", feet, upto=True).withColumns({"b_lo": F.col("below") + least, "b_cur": F.col("pos") - 1 + least})
    hit = zoned.where("b_lo <= b_cur").select("id", F.explode(F.sequence("b_lo", "b_cur")).alias("b_lo"), *[f"p{i}" for i in range(len(spec.conjuncts))])
    probes = hit.withColumns({"lo": F.lit(0).cast("long"), "hi": F.lit(2**62)}).withColumn("b_cur", F.col("b_lo"))
    weights = ["members", "id_sum"] if output == "counts" else []
    builds = stored.select("block", F.col("id").alias("place"), "id", *weights, *[F.col(c.right).cast("double").alias(f"v{i}") for i, c in enumerate(spec.conjuncts)])
    found = visit(probes, builds, spec, method, output)
    if output != "counts":
        return found.drop("tier")
    counted = found.groupBy("probe_id").agg(F.sum("n").alias("n_matches"), F.sum("s").alias("match_sum"))
    return _to_members(members, left, counted, [c.left for c in spec.conjuncts])


def _classes(df: DataFrame, fields: list[str]) -> DataFrame:
    """A row for each class of equal operands: its least id, its number of rows and the sum of their ids."""
    if "id" in fields:
        return df.select(*dict.fromkeys(["id", *fields]), F.lit(1).cast("long").alias("members"), F.col("id").alias("id_sum"))
    return df.groupBy(*dict.fromkeys(fields)).agg(F.min("id").alias("id"), F.count("*").alias("members"), F.sum("id").alias("id_sum"))


def _to_members(df: DataFrame, classes: DataFrame, counted: DataFrame, fields: list[str]) -> DataFrame:
    """(probe_id, n_matches, match_sum) of every row, from the counts of the classes; operands that are NULL match nothing."""
    fields = list(dict.fromkeys(fields))
    known = classes.select(F.col("id").alias("probe_id"), *fields).join(counted, "probe_id").select(*fields, "n_matches", "match_sum")
    return df.select(F.col("id").alias("probe_id"), *fields).join(known, fields, "left").select("probe_id", "n_matches", "match_sum").na.fill(0, ["n_matches", "match_sum"])


def nested_loop_join(left: DataFrame, right: DataFrame, spec: JoinSpec) -> DataFrame:
    """The naive batch baseline: every pair of classes of equal operands is tested, as a theta join leaves Spark no other way."""
    fields = [c.left for c in spec.conjuncts]
    probing, stored = _classes(left, fields), _classes(right, [c.right for c in spec.conjuncts])
    a, b = probing.select(F.struct("*").alias("l")), stored.select(F.struct("*").alias("r"))
    pairs = a.join(b, spec.holds("l", "r"))
    counted = pairs.groupBy(F.col("l.id").alias("probe_id")).agg(F.sum("r.members").alias("n_matches"), F.sum("r.id_sum").alias("match_sum"))
    return _to_members(left, probing, counted, fields)


def _counts(pairs: DataFrame, df: DataFrame) -> DataFrame:
    counted = pairs.groupBy("probe_id").agg(F.count("*").alias("n_matches"), F.sum("match_id").alias("match_sum"))
    return df.select(F.col("seq").alias("probe_id")).join(counted, "probe_id", "left").na.fill(0, ["n_matches", "match_sum"])


def _ways(df: DataFrame, spec: JoinSpec, side=None) -> list[tuple[DataFrame, DataFrame, JoinSpec]]:
    """(probing, stored, spec) of a self join or of both directions of a join of two sides; rows have own, n."""
    if side is None:
        both = df.withColumns({"own": F.col("seq"), "n": F.col("seq")})
        return [(both, both, spec)]
    both = two_streams(df, side)
    return [(both.where(F.col("side") == s), both.where(F.col("side") == 1 - s), x) for s, x in ((0, spec), (1, spec.flip()))]


def _fields(spec: JoinSpec) -> list[str]:
    return sorted({c.left for c in spec.conjuncts} | {c.right for c in spec.conjuncts})


def _all_ways(df: DataFrame, spec: JoinSpec, side, pairs_of) -> DataFrame:
    found = None
    for probing, stored, s in _ways(df, spec, side):
        pairs = pairs_of(probing, stored, s).where("r.own < l.n and r.own >= l.lo").where(s.holds("l", "r"))
        part = pairs.select(F.col("l.seq").alias("probe_id"), F.col("r.seq").alias("match_id"))
        found = part if found is None else found.unionByName(part)
    return _counts(found, df if side is None else two_streams(df, side))


def split_join(df: DataFrame, spec: JoinSpec, window, lanes: int = 4, side=None) -> DataFrame:
    """Stored tuples dealt round robin to lanes; a probe goes to all lanes, each of which runs nested loops over its share of the window."""

    def pairs_of(probing, stored, s):
        ranged = live_range(probing, window, TierConfig(), "n")
        lane = F.explode(F.sequence(F.lit(0), F.lit(lanes - 1))).alias("lane")
        left = ranged.select(lane, "b_lo", "b_cur", F.struct("seq", "n", "lo", *_fields(s)).alias("l")).select("lane", F.explode(F.sequence("b_lo", "b_cur")).alias("block"), "l")
        right = stored.select((F.col("own") % lanes).cast("int").alias("lane"), F.floor(F.col("own") / window.slide).cast("long").alias("block"), F.struct("seq", "own", *_fields(s)).alias("r"))
        return left.join(right, ["lane", "block"])

    return _all_ways(df, spec, side, pairs_of)


def broadcast_loop_join(df: DataFrame, spec: JoinSpec, window, lanes: int = 4, limit: int = BROADCAST_BYTES, side=None) -> DataFrame:
    """Probes are broadcast to all lanes and each runs nested loops over the tuples hashed to it, slide against slide.

    Probes above the size limit are broadcast in blocks of at most that size, dealt by number.
    """
    blocks = max(1, -(-df.count() // max(limit // ROW_BYTES, LEAST_ROWS)))
    slides = window.length // window.slide

    def pairs_of(probing, stored, s):
        # A stored tuple loops over the probes of the slides that can still see it, not over all that are broadcast.
        left = live_range(probing, window, TierConfig(), "n").select(F.col("b_cur").alias("slide"), F.struct("seq", "n", "lo", *_fields(s)).alias("l"))
        dealt = stored.withColumn("at", block_of(window, TierConfig(), "own")).repartition(lanes, "seq")
        right = dealt.select(F.explode(F.sequence("at", F.col("at") + (slides - 1))).alias("slide"), F.struct("seq", "own", *_fields(s)).alias("r"))
        live = (F.col("r.own") < F.col("l.n")) & (F.col("r.own") >= F.col("l.lo"))
        pairs = None
        for b in range(blocks):
            part = right.join(F.broadcast(left.where(F.col("l.seq") % blocks == b)), "slide").where(live & s.holds("l", "r"))
            pairs = part if pairs is None else pairs.unionByName(part)
        return pairs

    return _all_ways(df, spec, side, pairs_of)


def hash_window_join(df: DataFrame, spec: JoinSpec, window, side=None) -> DataFrame:
    """The engine's own equi-join on the equality conjuncts, the live test and the rest as residuals."""
    keys = [f"k{i}" for i in range(len(spec.equalities))]
    if not keys:
        raise ValueError("no equality conjunct")

    def pairs_of(probing, stored, s):
        # The live slides are part of the key, so that a hot value meets its window and not the stream.
        named = lambda part: [F.col(getattr(c, part)).alias(k) for c, k in zip(s.equalities, keys)]
        left = live_range(probing, window, TierConfig(), "n").select(*named("left"), F.explode(F.sequence("b_lo", "b_cur")).alias("block"), F.struct("seq", "n", "lo", *_fields(s)).alias("l"))
        right = stored.select(*named("right"), block_of(window, TierConfig(), "own").alias("block"), F.struct("seq", "own", *_fields(s)).alias("r"))
        return left.join(right, [*keys, "block"])

    return _all_ways(df, spec, side, pairs_of)
