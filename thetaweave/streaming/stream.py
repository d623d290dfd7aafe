"""The two-tier join over live streams: lane state, micro-batches, and native joins.

A stored tuple belongs to the merge interval (block) of its arrival.  While an interval is open its
tuples lie in arrival order; when it ends it is frozen: sorted columns, their orders and the permutation
are made once and kept, and probes read them as they are.  Blocks that no later tuple can reach are removed.

`two_tier_stream` keeps the blocks in the state of lanes; every tuple probes all lanes and is stored on
one, so the union over lanes is exact and nothing is found twice.  `two_tier_batches` keeps them as
files; a batch that is run again overwrites only what it wrote before.

Both join a stream with itself, or two sides of it, over windows of counts or of time.  Tuples come in
the order of `seq`; one whose number isn't above the last one of the batches before was delivered again and
is dropped, as its answer is out already.  A tuple is `queued` if an interval of the opposing stream ended
between the start of its batch and its arrival: it waits for that merge and then probes the new block.
"""

from __future__ import annotations

import io
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import BinaryType, LongType, StructField, StructType

from thetaweave.functions.kernels import COUNTERS, METHODS, Block
from thetaweave.operators.router import side_column, two_streams
from thetaweave.operators.two_tier import tests_of
from thetaweave.sources.tables import shared_folder
from thetaweave.spec import JoinSpec, TierConfig, TimeWindow

OUT = "probe_id long, lane long, n long, s long, queued boolean"


class Interval:
    """The stored tuples of one merge interval: places, ids and fields in arrival order; NaN stands for NULL."""

    def __init__(self, place: np.ndarray, ids: np.ndarray, fields: list[np.ndarray], orders: list[np.ndarray] | None = None, perm: np.ndarray | None = None):
        self.place, self.ids, self.fields, self.orders, self.perm = place, ids, fields, orders, perm

    @property
    def frozen(self) -> bool:
        return self.orders is not None

    def add(self, place, ids, fields) -> Interval:
        """With more tuples; one that is there already stays once."""
        fresh = ~np.isin(ids, self.ids)
        place, ids, *fields = (np.concatenate([a, b[fresh]]) for a, b in zip([self.place, self.ids, *self.fields], [place, ids, *fields]))
        order = np.argsort(place, kind="stable")
        return Interval(place[order], ids[order], [f[order] for f in fields])

    def freeze(self) -> Interval:
        block = self.block()
        return Interval(self.place, self.ids, self.fields, block.orders, block.perm if len(block.orders) == 2 else None)

    def block(self) -> Block:
        block = Block(self.ids, [(f, ~np.isnan(f)) for f in self.fields], self.orders)
        if self.perm is not None:
            block.__dict__["perm"] = self.perm
        return block

    def pack(self) -> bytes:
        out = io.BytesIO()
        extra = {f"o{i}": o.astype(np.int32) for i, o in enumerate(self.orders or [])} | ({} if self.perm is None else {"perm": self.perm.astype(np.int32)})
        np.savez(out, place=self.place, ids=self.ids, **{f"f{i}": f for i, f in enumerate(self.fields)}, **extra)
        return out.getvalue()

    @staticmethod
    def unpack(data: bytes) -> Interval:
        x = np.load(io.BytesIO(data))
        many = sum(n[0] == "f" for n in x.files)
        return Interval(x["place"], x["ids"], [x[f"f{i}"] for i in range(many)], [x[f"o{i}"] for i in range(many)] if "o0" in x.files else None, x["perm"] if "perm" in x.files else None)

    def answer(self, values: list[np.ndarray], at: list[int], tests: list[tuple], lo: np.ndarray, hi: np.ndarray, method: str) -> tuple[np.ndarray, np.ndarray]:
        """Matches and id sums of probes in this interval; at: which field each conjunct stores."""
        whole = self.block()
        block = Block.__new__(Block)
        block.__dict__.update(whole.__dict__ | {"fields": [whole.fields[i] for i in at], "orders": [whole.orders[i] for i in at], "sorted": [whole.sorted[i] for i in at]})
        if at != [0, 1]:
            block.__dict__.pop("perm", None)
        known = np.logical_and.reduce([~np.isnan(v) for v in values])
        a, b = block.head(np.searchsorted(self.place, lo)), block.head(np.searchsorted(self.place, hi))
        return METHODS[method](block, values, tests, a, np.where(known, b, 0), dict.fromkeys(COUNTERS, 0))


@dataclass(frozen=True)
class Plan:
    """Which fields probe and are stored in which direction, and what a tuple sees.

    A way is (probing side, stored side, left fields, right fields, tests); side None: a self join.
    """

    spec: JoinSpec
    window: object
    tiers: TierConfig
    two_sides: bool
    orientation: str = "new_left"

    @property
    def fields(self) -> list[str]:
        return sorted({c.left for c in self.spec.conjuncts} | {c.right for c in self.spec.conjuncts})

    @property
    def timed(self) -> bool:
        return isinstance(self.window, TimeWindow)

    @property
    def delta(self) -> int:
        return self.tiers.width(self.window) * (1_000_000 if self.timed else 1)

    @property
    def slide(self) -> int:
        return self.window.slide * (1_000_000 if self.timed else 1)

    def ways(self) -> list[tuple]:
        at = {f: i for i, f in enumerate(self.fields)}
        flip = self.spec.flip()
        turns = [(0, 1, self.spec), (1, 0, flip)] if self.two_sides else [(0, 0, self.spec)] + [(0, 0, flip)] * (self.orientation == "both")
        return [(p, s, [at[c.left] for c in x.conjuncts], [at[c.right] for c in x.conjuncts], tests_of(x)) for p, s, x in turns]

    def first_block(self, now):
        """The first live block for a tuple that arrives at place `now` of the opposing stream (or at that time)."""
        slides = self.window.length // self.window.slide
        if self.tiers.evict == "slide":
            lo = (now // self.slide - (slides - 1)) * self.slide
        elif self.tiers.evict == "delta":
            lo = (now // self.delta - (self.window.length // self.tiers.width(self.window) - 1)) * self.delta
        else:
            lo = now - self.window.length * (1_000_000 if self.timed else 1)
        lo = lo if self.timed else np.maximum(lo, 0)
        return lo // self.delta, (np.zeros_like(lo) if self.timed else lo)


def lane_processor(plan: Plan, lanes: int):
    """A stateful processor for one lane: intervals by side and number in map state, and how far the stream has come."""

    class Lane(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            whole = lambda *names: StructType([StructField(n, LongType()) for n in names])
            self.blocks = handle.getMapState("blocks", whole("side", "block"), StructType([StructField("data", BinaryType())]))
            self.seen = handle.getValueState("seen", whole("last", "n0", "n1", "now"))

        def handleInputRows(self, key, rows, timer_values):
            lane = int(key[0])
            last, n0, n1, before = self.seen.get() if self.seen.exists() else (-1, 0, 0, None)
            pdf = pd.concat(list(rows), ignore_index=True).drop_duplicates("seq").sort_values("seq", kind="stable")
            pdf = pdf[pdf["seq"] > last]
            if not len(pdf):
                return
            seq, side, t = (pdf[c].to_numpy(np.int64) for c in ("seq", "side", "t"))
            values = [pdf[f"f{i}"].to_numpy(float) for i in range(len(plan.fields))]
            one = side == 1
            c1, c0 = n1 + np.cumsum(one) - one, n0 + np.cumsum(~one) - ~one
            own, n = (np.where(one, c1, c0), np.where(one, c0, c1)) if plan.two_sides else (seq, seq)
            total = [n0 + int((~one).sum()), n1 + int(one.sum())] if plan.two_sides else [int(seq[-1]) + 1] * 2
            stored_at, now = (t, t) if plan.timed else (own, n)
            block, ends = stored_at // plan.delta, [int(t[-1])] * 2 if plan.timed else total
            held = {tuple(k): Interval.unpack(bytes(self.blocks.getValue(tuple(k))[0])) for k in self.blocks.keys()}
            mine = block % lanes == lane
            for s, b in sorted(set(zip(side[mine].tolist(), block[mine].tolist()))):
                at = mine & (side == s) & (block == b)
                none = Interval(np.zeros(0, np.int64), np.zeros(0, np.int64), [np.zeros(0)] * len(values))
                held[s, b] = held.get((s, b), none).add((seq if plan.timed else own)[at], seq[at], [v[at] for v in values])
                self.blocks.updateValue((s, b), (held[s, b].pack(),))
            count, added = np.zeros(len(seq), np.int64), np.zeros(len(seq), np.int64)
            b_lo, lo = plan.first_block(now)
            hi = seq if plan.timed else n
            for (s, b), interval in held.items():
                if not interval.frozen and (b + 1) * plan.delta <= ends[s]:
                    held[s, b] = interval = interval.freeze()
                    self.blocks.updateValue((s, b), (interval.pack(),))
                for p, stored, left, right, tests in plan.ways():
                    if stored != s:
                        continue
                    see = np.flatnonzero((side == p) & (b_lo <= b) & (now // plan.delta >= b))
                    if len(see):
                        c, x = interval.answer([values[i][see] for i in left], right, tests, lo[see], hi[see], plan.tiers.method)
                        count[see] += c
                        added[see] += x
            for s, b in held:
                if b < plan.first_block(np.int64(ends[s]))[0]:
                    self.blocks.removeKey((s, b))
            start = np.where(one, n0, n1) if plan.two_sides else np.full(len(seq), last + 1)
            start = np.full(len(seq), int(t[0]) if before is None else before) if plan.timed else start
            self.seen.update((int(seq[-1]), total[0], total[1], int(t[-1])))
            yield pd.DataFrame({"probe_id": seq, "lane": lane, "n": count, "s": added, "queued": now // plan.delta > start // plan.delta})

        def close(self) -> None:
            pass

    return Lane()


def _rows(df: DataFrame, plan: Plan, side) -> DataFrame:
    """seq, side (0 in a self join), t (microseconds of time windows) and the fields as doubles."""
    sided = df.withColumn("side", side_column(side)).where("side is not null") if plan.two_sides else df.withColumn("side", F.lit(0))
    t = F.unix_micros("ts") if plan.timed else F.lit(0)
    return sided.select(F.col("seq").cast("long").alias("seq"), "side", t.cast("long").alias("t"), *[F.col(f).cast("double").alias(f"f{i}") for i, f in enumerate(plan.fields)])


def two_tier_stream(stream: DataFrame, spec: JoinSpec, window, tiers: TierConfig | None = None, side=None, orientation: str = "new_left") -> DataFrame:
    """(probe_id, lane, n, s, queued): matches of each tuple of a stream with dense arrival numbers `seq`, by lane.

    Needs the RocksDB state store; sum over lanes for each probe to get its answer.
    """
    tiers = tiers or TierConfig()
    plan = Plan(spec, window, tiers, side is not None, orientation)
    lane = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(tiers.lanes - 1).cast("long"))).alias("lane")
    return _rows(stream, plan, side).select(lane, "*").groupBy("lane").transformWithStateInPandas(lane_processor(plan, tiers.lanes), OUT, "Append", "None")


GRAIN = 100
STORED = "side int, block long, slide long, frozen boolean, data binary, batch_id long"


def _delete(spark, *paths: str) -> None:
    for p in paths:
        at = spark._jvm.org.apache.hadoop.fs.Path(p)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def _gone(spark, path: str, dead) -> None:
    """Deletes the folders of slides that dead(side, slide) names, and those left empty."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(spark._jsc.hadoopConfiguration())
    below = lambda p: [x.getPath() for x in fs.listStatus(p) if x.isDirectory()]
    number = lambda p: int(p.getName().split("=")[1])
    for batch in below(at):
        kept = 0
        for side in below(batch):
            for slide in below(side):
                if dead(number(side), number(slide)):
                    fs.delete(slide, True)
                else:
                    kept += 1
        if not kept:
            fs.delete(batch, True)


def batch_step(spark, plan: Plan, side, root: str, lot: int | None = None):
    """The work of one micro-batch, as a function of the batch and its number; lot as in two_tier_batches.

    What is deleted is out of reach of the batch itself, not only of later ones, so that a batch can be
    run again with the same answers.
    """
    window, tiers = plan.window, plan.tiers
    grain = GRAIN if lot else 1  # slides in a folder of the store
    many, delta, slide = len(plan.fields), plan.delta, plan.slide
    fields = [f"f{i}" for i in range(many)]
    meta = "last long, n0 long, n1 long, now long, batch_id long"

    def numbers(table: pa.Table, name: str) -> np.ndarray:
        return table.column(name).to_numpy(zero_copy_only=False)

    def packed(ends: list[int]):
        def run(key, new: pa.Table, old: pa.Table) -> pa.Table:
            s, b = (k.as_py() for k in key)
            interval = Interval.unpack(old.column("data")[0].as_py()) if old.num_rows else Interval(np.zeros(0, np.int64), np.zeros(0, np.int64), [np.zeros(0)] * many)
            if new.num_rows:
                interval = interval.add(numbers(new, "place"), numbers(new, "seq"), [np.asarray(new.column(f).fill_null(np.nan).to_numpy(zero_copy_only=False), float) for f in fields])
            if (b + 1) * delta <= ends[s]:
                interval = interval.freeze()
            return pa.table({"side": pa.array([s], pa.int32()), "block": [b], "slide": [b * delta // slide // grain * grain], "frozen": [interval.frozen], "data": pa.array([interval.pack()], pa.binary())})

        return run

    def probing(left: list[int], right: list[int], tests: list[tuple]):
        def run(probes: pa.Table, stored: pa.Table) -> pa.Table:
            if not probes.num_rows or not stored.num_rows:
                return pa.table({"probe_id": pa.array([], pa.int64()), "n": pa.array([], pa.int64()), "s": pa.array([], pa.int64())})
            values = [np.asarray(probes.column(f"f{i}").fill_null(np.nan).to_numpy(zero_copy_only=False), float) for i in left]
            n, s = Interval.unpack(stored.column("data")[0].as_py()).answer(values, right, tests, numbers(probes, "lo"), numbers(probes, "hi"), tiers.method)
            return pa.table({"probe_id": numbers(probes, "seq"), "n": n.astype(np.int64), "s": s.astype(np.int64)})

        return run

    def live_from(df: DataFrame, now) -> DataFrame:
        """Adds b_lo and lo, as Plan.first_block."""
        grain = {"slide": slide, "delta": delta}.get(tiers.evict)
        length = window.length * (1_000_000 if plan.timed else 1)
        lo = now - length if grain is None else (F.floor(now / grain) - (length // grain - 1)) * grain
        lo = lo.cast("long") if plan.timed else F.greatest(lo, F.lit(0)).cast("long")
        return df.withColumns({"b_lo": F.floor(lo / delta).cast("long"), "lo": F.lit(0).cast("long") if plan.timed else lo})

    def put(batch: DataFrame, batch_id: int) -> None:
        done = spark.read.schema(meta).parquet(f"{root}/seen").where(F.col("batch_id") < batch_id).orderBy(F.desc("batch_id")).first() if batch_id else None
        last, n0, n1, before = (done.last, done.n0, done.n1, done.now) if done else (-1, 0, 0, None)
        if done and before is not None:
            reached = [before, before] if plan.timed else [n0, n1] if plan.two_sides else [last + 1] * 2
            first = [int(plan.first_block(np.int64(x))[0]) * delta // slide for x in reached]
            _gone(spark, f"{root}/store", lambda s, x: x + grain - 1 < first[s])
        rows = _rows(batch, plan, side).dropDuplicates(["seq"]).where(F.col("seq") > last)
        # Fields are named for the join by now; the sides were given as columns of the stream.
        stamped = two_streams(rows, "side") if plan.two_sides else rows.withColumns({"own": F.col("seq"), "n": F.col("seq")})
        if plan.two_sides:
            mine = F.col("side") == 0
            stamped = stamped.withColumns({"own": F.col("own") + F.when(mine, n0).otherwise(n1), "n": F.col("n") + F.when(mine, n1).otherwise(n0)})
        stamped.write.mode("overwrite").parquet(f"{root}/arrived/batch_id={batch_id}")
        tuples = spark.read.schema(stamped.schema).parquet(f"{root}/arrived/batch_id={batch_id}")
        span = tuples.agg(F.max("seq").alias("last"), F.sum((F.col("side") == 0).cast("long")).alias("n0"), F.sum((F.col("side") == 1).cast("long")).alias("n1"), F.max("t").alias("now"), F.min_by("t", "seq").alias("begun")).first()
        if span["last"] is None:
            spark.createDataFrame([(last, n0, n1, before)], "last long, n0 long, n1 long, now long").write.mode("overwrite").parquet(f"{root}/seen/batch_id={batch_id}")
            return
        total = [n0 + span.n0, n1 + span.n1] if plan.two_sides else [span["last"] + 1] * 2
        now = max(span.now, before or span.now)
        ends = [now, now] if plan.timed else total
        at, come = (F.col("t"), F.col("t")) if plan.timed else (F.col("own"), F.col("n"))
        place = F.col("seq") if plan.timed else F.col("own")
        new = tuples.select("side", F.floor(at / delta).cast("long").alias("block"), place.alias("place"), "seq", *fields)
        store = spark.read.schema(STORED).parquet(f"{root}/store") if batch_id and before is not None else spark.createDataFrame([], STORED)
        latest = lambda df: df.groupBy("side", "block").agg(F.max_by(F.struct("frozen", "data"), "batch_id").alias("x")).select("side", "block", "x.*")
        open_ = latest(store.where(F.col("batch_id") < batch_id)).where("not frozen")
        built = new.groupBy("side", "block").cogroup(open_.groupBy("side", "block")).applyInArrow(packed(ends), "side int, block long, slide long, frozen boolean, data binary")
        built.write.mode("overwrite").partitionBy("side", "slide").parquet(f"{root}/store/batch_id={batch_id}")
        least = [int(plan.first_block(np.int64(x))[0]) * delta // slide for x in (ends if plan.timed else [n0, n1] if plan.two_sides else [last + 1] * 2)]
        if plan.timed:  # the earliest tuple of the batch reaches furthest back
            least = [int(plan.first_block(np.int64(min(span.begun, now)))[0]) * delta // slide] * 2
        live = spark.read.schema(STORED).parquet(f"{root}/store").where(F.col("batch_id") <= batch_id).where(F.col("slide") + (grain - 1) >= F.when(F.col("side") == 0, least[0]).otherwise(least[1]))
        blocks = latest(live)
        found = None
        for p, s, left, right, tests in plan.ways():
            ranged = live_from(tuples.where(F.col("side") == p).withColumn("hi", F.col("seq") if plan.timed else F.col("n")), come)
            visits = ranged.where(F.floor(come / delta) >= F.col("b_lo")).select(F.explode(F.sequence("b_lo", F.floor(come / delta).cast("long"))).alias("block"), "seq", "lo", "hi", *fields)
            part = visits.groupBy("block").cogroup(blocks.where(F.col("side") == s).groupBy("block")).applyInArrow(probing(left, right, tests), "probe_id long, n long, s long")
            found = part if found is None else found.unionByName(part)
        counted = found.groupBy("probe_id").agg(F.sum("n").alias("n_matches"), F.sum("s").alias("match_sum"))
        start = F.lit(before if before is not None else span.begun) if plan.timed else F.when(F.col("side") == 0, n1).otherwise(n0) if plan.two_sides else F.lit(last + 1)
        if lot:
            start = F.floor(F.col("seq") / lot) * lot
        every = tuples.select(F.col("seq").alias("probe_id"), (F.floor(come / delta) > F.floor(start / delta)).alias("queued"))
        every.join(counted, "probe_id", "left").na.fill(0, ["n_matches", "match_sum"]).write.mode("overwrite").parquet(f"{root}/results/batch_id={batch_id}")
        spark.createDataFrame([(span["last"], total[0], total[1], now)], "last long, n0 long, n1 long, now long").write.mode("overwrite").parquet(f"{root}/seen/batch_id={batch_id}")
        _delete(spark, f"{root}/arrived/batch_id={batch_id}", f"{root}/seen/batch_id={batch_id - 2}")

    return put


def two_tier_batches(stream: DataFrame, spec: JoinSpec, window, tiers: TierConfig | None = None, side=None, orientation: str = "new_left", root: str | None = None, lot: int | None = None) -> DataFrame:
    """(probe_id, n_matches, match_sum, queued) of every tuple, run batch by batch over files under root.

    lot: tuples that arrive together, where a micro-batch takes many such lots at once: `queued` then counts from the
    start of a tuple's lot and not of its micro-batch.  For self joins over counts.

    A batch deletes the slides that nothing can reach any more, packs its tuples into their intervals,
    freezes those that have ended, and probes the live ones with its own tuples alone.
    """
    if lot and (side is not None or isinstance(window, TimeWindow)):
        raise ValueError("lots are counted by arrival numbers: a self join over a window of counts")
    spark, root = stream.sparkSession, root or shared_folder(stream.sparkSession)
    put = batch_step(spark, Plan(spec, window, tiers or TierConfig(), side is not None, orientation), side, root, lot)
    query = stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema("probe_id long, queued boolean, n_matches long, match_sum long").parquet(f"{root}/results").select("probe_id", "n_matches", "match_sum", "queued")


def _slot(ts: str, seconds: int):
    return F.floor(F.unix_micros(ts) / (max(1, seconds) * 1_000_000)).cast("long")


def _near_slots(ts: str, seconds: int):
    """The slots that hold all times within `seconds` of ts."""
    return F.explode(F.sequence(_slot(ts, seconds) - 1, _slot(ts, seconds) + 1)).alias("slot")


def native_lane_join(stream: DataFrame, spec: JoinSpec, side, seconds: int, lanes: int = 4, delay: str = "0 seconds") -> DataFrame:
    """(left_id, right_id): Spark's own stream-stream join, which needs an equality; tuples of the right
    side live on one lane, those of the left go to all.  Live: within `seconds` of event time.

    A lane's state is keyed by slots of that length, so that a tuple meets the slots in reach and not all that is stored."""
    fields = sorted({c.left for c in spec.conjuncts} | {c.right for c in spec.conjuncts})
    sided = stream.withColumn("side", side_column(side))
    a = sided.where("side = 0").withColumn("lane", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(lanes - 1).cast("long")))).select("lane", _near_slots("ts", seconds), F.col("ts").alias("ts_l"), F.col("seq").alias("seq_l"), *[F.col(f).alias(f"{f}_l") for f in fields])
    b = sided.where("side = 1").select((F.col("seq") % lanes).alias("lane"), _slot("ts", seconds).alias("slot"), F.col("ts").alias("ts_r"), F.col("seq").alias("seq_r"), *[F.col(f).alias(f"{f}_r") for f in fields])
    a, b = a.withWatermark("ts_l", delay), b.withWatermark("ts_r", delay)
    near = (F.col("ts_r") >= F.col("ts_l") - F.expr(f"interval {seconds} seconds")) & (F.col("ts_r") <= F.col("ts_l") + F.expr(f"interval {seconds} seconds"))
    test = F.lit(True)
    for c in spec.conjuncts:
        x, y = F.col(f"{c.left}_l"), F.col(f"{c.right}_r")
        test = test & ({"<": x < y, "<=": x <= y, ">": x > y, ">=": x >= y, "=": x == y, "!=": x != y}[c.op] if hasattr(c, "op") else F.abs(x - y) < c.width)
    return a.join(b, (a.lane == b.lane) & (a.slot == b.slot) & near & test).select(F.col("seq_l").alias("left_id"), F.col("seq_r").alias("right_id"))


def hash_equi_stream(stream: DataFrame, left_key: str, right_key: str, side, seconds: int, delay: str = "0 seconds") -> DataFrame:
    """(left_id, right_id): the native equi-join of two sides within `seconds` of event time; slots of that length are part of the key."""
    sided = stream.withColumn("side", side_column(side))
    a = sided.where("side = 0").select(F.col(left_key).alias("kl"), _near_slots("ts", seconds), F.col("ts").alias("ts_l"), F.col("seq").alias("seq_l")).withWatermark("ts_l", delay)
    b = sided.where("side = 1").select(F.col(right_key).alias("kr"), _slot("ts", seconds).alias("slot"), F.col("ts").alias("ts_r"), F.col("seq").alias("seq_r")).withWatermark("ts_r", delay)
    near = (F.col("ts_r") >= F.col("ts_l") - F.expr(f"interval {seconds} seconds")) & (F.col("ts_r") <= F.col("ts_l") + F.expr(f"interval {seconds} seconds"))
    return a.join(b, (F.col("kl") == F.col("kr")) & (a.slot == b.slot) & near).select(F.col("seq_l").alias("left_id"), F.col("seq_r").alias("right_id"))
