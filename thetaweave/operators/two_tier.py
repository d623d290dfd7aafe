"""The two-tier join over sliding windows, replayed as one batch plan.

A probe visits the blocks that are live for it: frozen ones, and the head of the interval
that was open when it arrived.  Stored tuples are dealt once, by block; narrow probe rows are
copied to their live blocks; one cogroup for each block runs the kernel.  Work and traffic
follow the number of live (probe, block) pairs and not the number of lanes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.functions.kernels import COUNTERS, METHODS, Block, pairs_of
from thetaweave.operators.router import STAMPED, block_of, live_range, side_column, two_streams
from thetaweave.spec import Band, Cmp, JoinSpec, TierConfig, TimeWindow

PROBE_CHUNK = 1 << 17


def tests_of(spec: JoinSpec) -> list[tuple]:
    return [("cmp", c.op) if isinstance(c, Cmp) else ("band", c.width, c.closed) for c in spec.conjuncts]


def _column(table: pa.Table, name: str):
    return table.column(name).to_numpy(zero_copy_only=False)


def _numbers(table: pa.Table, name: str) -> tuple[np.ndarray, np.ndarray]:
    """Values as doubles, and which of them aren't NULL (NaN is a value)."""
    col = table.column(name)
    return np.asarray(col.fill_null(0.0).to_numpy(zero_copy_only=False), float), np.asarray(col.is_valid().to_numpy(zero_copy_only=False), bool)


def visit(probes: DataFrame, builds: DataFrame, spec: JoinSpec, method: str, output: str, split: int = 1, tasks: int = 0, span: int = 1, tiered: bool = True) -> DataFrame:
    """Matches of probes(id, b_lo, b_cur, lo, hi, p0..) in builds(block, place, id, v0..).

    split: parts of each block, numbered block * split + part; all parts of the last block are open.
    hi: places of the opposing stream that the probe may see (its arrival); lo: first live place.
    output: 'counts' gives (probe_id, tier, n, s), 'pairs' (probe_id, match_id, tier), 'cells'
    (probe_id, match_id, block, b_cur), and 'work' the counters of each block.
    builds may have members and id_sum: a stored tuple stands for so many, whose ids have that sum.
    tasks: as in TierConfig.
    span: neighbouring blocks that are read together (counts alone): a probe goes once to each such group that it
    sees, instead of once to each block.  By permutation, the blocks of a group are merged to runs of doubling
    size, of which a probe reads those that make up its live part; other designs take block after block.
    tiered: whether tiers are told apart (else all of a group counts as immutable).
    """
    if span > 1:
        return _visit_groups(probes, builds, spec, method, split, span, tiered)
    k, tests = len(spec.conjuncts), tests_of(spec)
    schema = {"counts": "probe_id long, tier string, n long, s long", "pairs": "probe_id long, match_id long, tier string", "cells": "probe_id long, match_id long, block long, b_cur long", "work": "block long, probes long, stored long, " + ", ".join(f"{c} long" for c in COUNTERS)}[output]
    visits = probes.where("b_lo <= b_cur").withColumn("block", F.explode(F.sequence("b_lo", "b_cur"))).drop("b_lo").select("block", F.col("id").alias("pid"), "b_cur", "lo", "hi", *[f"p{i}" for i in range(k)])
    weights = [F.col(c).alias(c) for c in ("members", "id_sum") if c in builds.columns]
    stored = builds.select(F.col("block").alias("own_block"), F.col("place").alias("place"), F.col("id").alias("sid"), *weights, *[F.col(f"v{i}").alias(f"v{i}") for i in range(k)])

    # A side without rows comes without columns.
    empty_probes = pa.table({c: pa.array([], pa.int64()) for c in ("block", "pid", "b_cur", "lo", "hi")} | {f"p{i}": pa.array([], pa.float64()) for i in range(k)})
    empty_stored = pa.table({c: pa.array([], pa.int64()) for c in ("own_block", "place", "sid")} | {f"v{i}": pa.array([], pa.float64()) for i in range(k)})

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        work = dict.fromkeys(COUNTERS, 0)
        if not left.num_rows:
            left = empty_probes
        if not right.num_rows:
            right = empty_stored
        order = np.argsort(_column(right, "place"), kind="stable")
        place = _column(right, "place")[order]
        ids = _column(right, "sid")[order] if "sid" in right.column_names else place  # the optimizer sends equal columns once
        fields = [tuple(x[order] for x in _numbers(right, f"v{i}")) for i in range(k)]
        block = Block(ids, fields)
        weighted = [Block(_column(right, c)[order], fields, block.orders) for c in ("members", "id_sum") if c in right.column_names]
        out = []
        at = _column(left, "block")[0] if left.num_rows else None
        # Probes that see the open interval come together, as their chunks sort its runs.
        by = np.argsort(_column(left, "b_cur"), kind="stable") if left.num_rows > PROBE_CHUNK else None
        left = left if by is None else left.combine_chunks()
        for start in range(0, left.num_rows, PROBE_CHUNK):
            part = left.slice(start, PROBE_CHUNK) if by is None else left.take(pa.array(by[start : start + PROBE_CHUNK]))
            ps = [_numbers(part, f"p{i}") for i in range(k)]
            known = np.logical_and.reduce([x[1] for x in ps]) if k else np.ones(part.num_rows, bool)
            pid, tier = _column(part, "pid"), np.where(at > _column(part, "b_cur") - split, "mutable", "immutable")
            lo = block.head(np.searchsorted(place, _column(part, "lo")))
            seen = _column(part, "hi") if "hi" in part.column_names else pid
            hi = np.where(known, block.head(np.searchsorted(place, seen)), 0)
            values = [x[0] for x in ps]
            if output in ("pairs", "cells"):
                owner, tup = pairs_of(block, values, tests, lo, hi, work)
                extra = {"tier": pa.array(tier[owner], pa.string())} if output == "pairs" else {"block": np.full(len(owner), at), "b_cur": _column(part, "b_cur")[owner]}
                out.append(pa.table({"probe_id": pid[owner], "match_id": block.ids[tup]} | extra))
            else:
                if weighted:
                    n, s = (METHODS[method](b, values, tests, lo, hi, work)[1] for b in weighted)
                else:
                    n, s = METHODS[method](block, values, tests, lo, hi, work)
                if output == "counts":
                    out.append(pa.table({"probe_id": pid, "tier": pa.array(tier, pa.string()), "n": n.astype(np.int64), "s": s.astype(np.int64)}))
        if output == "work":
            return pa.table({"block": [int(at if at is not None else _column(right, "own_block")[0])], "probes": [left.num_rows], "stored": [right.num_rows]} | {c: [int(work[c])] for c in COUNTERS})
        names = [x.split()[0] for x in schema.split(", ")]
        empty = pa.table({c: pa.array([], pa.string() if c == "tier" else pa.int64()) for c in names})
        return pa.concat_tables(out) if out else empty

    if tasks:
        n = tasks if tasks > 0 else (stored.agg(F.countDistinct("own_block")).first()[0] or 1)
        visits, stored = visits.repartition(n, "block"), stored.repartition(n, "own_block")
    return visits.groupBy("block").cogroup(stored.groupBy("own_block")).applyInArrow(run, schema)


def _visit_groups(probes: DataFrame, builds: DataFrame, spec: JoinSpec, method: str, split: int, span: int, tiered: bool) -> DataFrame:
    """visit() with counts, by groups of `span` blocks (of each part, where blocks are dealt to parts)."""
    k, tests = len(spec.conjuncts), tests_of(spec)
    fields = [f"p{i}" for i in range(k)]
    groups = lambda c: F.floor(F.floor(F.col(c) / split) / span).cast("long")
    seen = probes.where("b_lo <= b_cur").select(F.explode(F.sequence(groups("b_lo"), groups("b_cur"))).alias("at"), F.col("id").alias("pid"), "b_lo", "b_cur", "lo", "hi", *fields)
    if split > 1:
        seen = seen.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(split - 1))))
    visits = seen.select((F.col("at") * split + (F.col("part") if split > 1 else F.lit(0))).alias("grp"), "pid", "b_lo", "b_cur", "lo", "hi", *fields)
    own = groups("block") * split + F.pmod("block", F.lit(split))
    stored = builds.select(own.alias("own_grp"), "block", F.col("place").alias("place"), F.col("id").alias("sid"), *[F.col(f"v{i}").alias(f"v{i}") for i in range(k)])
    schema = "probe_id long, tier string, n long, s long"
    together = method == "permutation" and k == 2 and all(t[1:] != ("!=",) for t in tests)

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        work = dict.fromkeys(COUNTERS, 0)
        none = pa.table({"probe_id": pa.array([], pa.int64()), "tier": pa.array([], pa.string()), "n": pa.array([], pa.int64()), "s": pa.array([], pa.int64())})
        if not left.num_rows:
            return none
        pid, b_lo, b_cur, lo = (_column(left, c) for c in ("pid", "b_lo", "b_cur", "lo"))
        hi = _column(left, "hi") if "hi" in left.column_names else pid
        ps = [_numbers(left, f) for f in fields]
        known, values = np.logical_and.reduce([x[1] for x in ps]), [x[0] for x in ps]
        count, total, young, young_total = (np.zeros(len(pid), np.int64) for _ in range(4))
        if right.num_rows:
            block, place = _column(right, "block"), _column(right, "place")
            order = np.lexsort((place, block))
            block, place = block[order], place[order]
            ids = _column(right, "sid")[order] if "sid" in right.column_names else place
            stored_fields = [tuple(x[order] for x in _numbers(right, f"v{i}")) for i in range(k)]
            if together and (place[1:] >= place[:-1]).all():
                whole = Block(ids, stored_fields)
                first = np.maximum(np.searchsorted(block, b_lo), np.searchsorted(place, lo))
                last = np.minimum(np.searchsorted(block, b_cur, "right"), np.searchsorted(place, hi))
                turn = np.clip(np.searchsorted(block, b_cur - (split - 1)), first, np.maximum(first, last)) if tiered else last
                pieces = [(first, turn, count, total), (turn, last, young, young_total)] if tiered else [(first, last, count, total)]
                for a, b, n, s in pieces:
                    at = np.flatnonzero(known & (a < b))
                    for own in (at[i : i + PROBE_CHUNK] for i in range(0, len(at), PROBE_CHUNK)):
                        n[own], s[own] = METHODS[method](whole, [v[own] for v in values], tests, whole.head(a[own]), whole.head(b[own]), work)
            else:
                edges = np.flatnonzero(np.r_[True, block[1:] != block[:-1]])
                by = np.argsort(b_cur, kind="stable")
                cur = b_cur[by]
                longest = int((b_cur - b_lo).max())
                for x, y in zip(edges, np.r_[edges[1:], len(block)]):
                    b = int(block[x])
                    near = by[np.searchsorted(cur, b) : np.searchsorted(cur, b + longest, "right")]
                    near = near[known[near] & (b_lo[near] <= b)]
                    if not len(near):
                        continue
                    one = Block(ids[x:y], [(f[x:y], ok[x:y]) for f, ok in stored_fields])
                    for own in (near[i : i + PROBE_CHUNK] for i in range(0, len(near), PROBE_CHUNK)):
                        a, z = (one.head(np.searchsorted(place[x:y], c[own])) for c in (lo, hi))
                        n, s = METHODS[method](one, [v[own] for v in values], tests, a, np.maximum(a, z), work)
                        old = ~(b > b_cur[own] - split) if tiered else np.ones(len(own), bool)
                        count[own[old]] += n[old].astype(np.int64)
                        total[own[old]] += s[old].astype(np.int64)
                        young[own[~old]] += n[~old].astype(np.int64)
                        young_total[own[~old]] += s[~old].astype(np.int64)
        tier = lambda name, n: pa.array([name] * n, pa.string())
        if not tiered:
            return pa.table({"probe_id": pid, "tier": tier("immutable", len(pid)), "n": count, "s": total})
        here = int(_column(left, "grp")[0]) // split
        old, new = np.flatnonzero(b_lo // split // span <= np.minimum(here, (b_cur // split - 1) // span)), np.flatnonzero(b_cur // split // span == here)
        old = old[b_lo[old] // split < b_cur[old] // split]
        old = old[(b_cur[old] // split - 1) // span >= here]
        return pa.concat_tables(pa.table({"probe_id": pid[at], "tier": tier(name, len(at)), "n": n[at], "s": s[at]}) for name, at, n, s in (("immutable", old, count, total), ("mutable", new, young, young_total)))

    return visits.groupBy("grp").cogroup(stored.groupBy("own_grp")).applyInArrow(run, schema)


TOGETHER = 1 << 13  # stored tuples of a group of blocks at least, eight times that at most


def blocks_together(df: DataFrame, window, tiers: TierConfig) -> int:
    """How many blocks are read together; few groups for a window mean few copies of a probe.  For times by the mean rate."""
    if tiers.tasks or isinstance(window, tuple):
        return 1
    delta = tiers.width(window)
    if not isinstance(window, TimeWindow):
        return max(1, max(TOGETHER, min(4 * window.length, 8 * TOGETHER)) // delta)
    n, first, last = df.agg(F.count("*"), F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts"))).first()
    if not n or last == first:
        return 1
    rows = max(1.0, n * delta * 1e6 / (last - first))  # of a block
    return int(max(1, 8 * TOGETHER // rows))


def _pieces(df: DataFrame, spec: JoinSpec, window, tiers: TierConfig, place: str, n: str, right_fields: bool = True) -> tuple[DataFrame, DataFrame]:
    """Probe and stored frames of one direction: left fields probe, right fields are stored."""
    timed = isinstance(window, TimeWindow)
    ranged = live_range(df, window, tiers, n)
    parts = tiers.split
    first, last = F.col("b_lo") * parts, F.col("b_cur") * parts + (parts - 1)
    probes = ranged.select("id", first.alias("b_lo"), last.alias("b_cur"), F.col("lo").alias("lo"), F.col("seq" if timed else n).alias("hi"), *[F.col(c.left).cast("double").alias(f"p{i}") for i, c in enumerate(spec.conjuncts)])
    block = block_of(window, tiers, place) * parts + F.pmod(F.col(place), F.lit(parts))
    builds = df.select(block.alias("block"), F.col("seq" if timed else place).alias("place"), "id", *[F.col(c.right).cast("double").alias(f"v{i}") for i, c in enumerate(spec.conjuncts)])
    return probes, builds


def directions(df: DataFrame, spec: JoinSpec, window, tiers: TierConfig, side=None, orientation: str = "new_left") -> list[tuple[DataFrame, DataFrame, JoinSpec]]:
    """(probes, builds, spec) of each direction of a self join or of a join of two sides.

    window: one for both sides, or a pair of the left and the right stream's; a tuple sees the other stream's.
    df has seq, a dense arrival number, and the fields.  For a self join the tuple probes
    before it is stored, so it never meets itself.
    """
    if side is None:
        named = df.withColumn("id", F.col("seq"))
        out = [(*_pieces(named, spec, window, tiers, "seq", "seq"), spec)]
        if orientation == "both":
            out.append((*_pieces(named, spec.flip(), window, tiers, "seq", "seq"), spec.flip()))
        return out
    both = df.withColumn("id", F.col("seq")) if isinstance(side, str) and side == STAMPED else two_streams(df.withColumn("id", F.col("seq")), side)
    out = []
    windows = window if isinstance(window, tuple) else (window, window)
    for probe_side, s in ((0, spec), (1, spec.flip())):
        seen = windows[1 - probe_side]
        probes = _pieces(both.where(F.col("side") == probe_side), s, seen, tiers, "own", "n")[0]
        builds = _pieces(both.where(F.col("side") == 1 - probe_side), s, seen, tiers, "own", "n")[1]
        out.append((probes, builds, s))
    return out


def two_tier_join(df: DataFrame, spec: JoinSpec, window, tiers: TierConfig | None = None, side=None, orientation: str = "new_left", output: str = "counts") -> DataFrame:
    """Matches of every tuple with the live tuples of the opposing stream (or of its own, if side is None).

    counts: probe_id, n_matches, match_sum, one row for each tuple; tiers: the same by tier;
    pairs: probe_id, match_id, tier; work: counters.  `side` is a column or SQL expression that is 0 or 1 (NULL: in
    neither stream).  Columns: seq (dense, by arrival), ts for time windows, and the fields.
    """
    tiers = tiers or TierConfig()
    raw = "counts" if output in ("counts", "tiers") else output
    found = None
    span = blocks_together(df, window, tiers) if raw == "counts" else 1
    for probes, builds, s in directions(df, spec, window, tiers, side, orientation):
        part = visit(probes, builds, s, tiers.method, raw, tiers.split, tiers.tasks, span, output == "tiers")
        found = part if found is None else found.unionByName(part)
    if raw != "counts":
        return found
    by = ["probe_id", "tier"] if output == "tiers" else ["probe_id"]
    return found.groupBy(*by).agg(F.sum("n").alias("n_matches"), F.sum("s").alias("match_sum"))


def per_window(df: DataFrame, spec: JoinSpec, window: TimeWindow, side, tasks: int = 0) -> DataFrame:
    """(window_start, left_id, right_id): every window instance reports all its pairs.

    Pairs are found once, slide against slide; two tuples share the instances that begin after neither of
    their slides and end before neither.
    """
    slides, grain = window.length // window.slide, window.slide * 1_000_000
    sided = df.withColumns({"side": side_column(side), "slide": F.floor(F.unix_micros("ts") / grain).cast("long")})
    a, b = sided.where("side = 0"), sided.where("side = 1")
    probes = a.select(F.col("seq").alias("id"), (F.col("slide") - (slides - 1)).alias("b_lo"), (F.col("slide") + (slides - 1)).alias("b_cur"), F.lit(0).cast("long").alias("lo"), F.lit(2**62).alias("hi"), *[F.col(c.left).cast("double").alias(f"p{i}") for i, c in enumerate(spec.conjuncts)])
    builds = b.select(F.col("slide").alias("block"), F.col("seq").alias("place"), F.col("seq").alias("id"), *[F.col(c.right).cast("double").alias(f"v{i}") for i, c in enumerate(spec.conjuncts)])
    cells = visit(probes, builds, spec, "pairs", "cells", tasks=tasks).withColumn("own", F.col("b_cur") - (slides - 1))
    first, last = F.greatest("own", "block") - (slides - 1), F.least("own", "block")
    start = F.explode(F.sequence(first, last))
    return cells.select(start.alias("w"), "probe_id", "match_id").select(F.timestamp_micros(F.col("w") * grain).alias("window_start"), F.col("probe_id").alias("left_id"), F.col("match_id").alias("right_id"))


def grid_block_join(df: DataFrame, spec: JoinSpec, window, tiers: TierConfig, output: str = "counts") -> DataFrame:
    """The same self join by DataFrame operators alone: an equi-join on live blocks and residual conjuncts."""
    delta = tiers.width(window)
    fields = sorted({c.left for c in spec.conjuncts} | {c.right for c in spec.conjuncts})
    probes = live_range(df, window, tiers, "seq").select(F.explode(F.sequence("b_lo", "b_cur")).alias("block"), F.struct("seq", "lo", *fields).alias("l"))
    builds = df.select(F.floor(F.col("seq") / delta).cast("long").alias("block"), F.struct("seq", *fields).alias("r"))
    pairs = probes.join(builds, "block").where(F.col("r.seq") < F.col("l.seq")).where(F.col("r.seq") >= F.col("l.lo")).where(spec.holds("l", "r"))
    if output == "pairs":
        return pairs.select(F.col("l.seq").alias("probe_id"), F.col("r.seq").alias("match_id"))
    counted = pairs.groupBy(F.col("l.seq").alias("probe_id")).agg(F.count("*").alias("n_matches"), F.sum("r.seq").alias("match_sum"))
    return df.select(F.col("seq").alias("probe_id")).join(counted, "probe_id", "left").na.fill(0, ["n_matches", "match_sum"])


__all__ = ["Band", "two_tier_join", "per_window", "grid_block_join", "visit", "directions"]
