"""Removal of long byte strings that occur more than once, by suffix arrays in shards.

A byte is removed if a WINDOW-byte string that starts anywhere else as well covers it.

1. Anchors.  In every window the GRAM-byte string with the smallest hash is its anchor, so
   equal windows have equal anchors at equal offsets.  Windows of one anchor whose offsets are
   near share a block of bytes; the hash of that block is the key under which equal windows
   are sure to meet.  Neighbouring windows of a text with one key form a piece.
2. Keys met only once are dropped.  Pieces equal to another piece are repeated as a whole.
3. The different pieces that share a key go to shards.  A shard's suffix array is built by
   induced sorting; permuted common prefixes of WINDOW bytes and more tie the windows that repeat.

Keys that very many different pieces share are split by blocks twice as narrow in offset, again
and again, down to single windows; so no shard gathers an unbounded group.

Defined results: null and empty texts have 0 bytes and keep the hash of the empty string; of a
repeated row every copy counts as elsewhere; long texts are read in overlapping segments.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.llm.debruijn_dedup import LAST_ID, among
from thetaweave.llm.jaccard_join import FILTER_BITS, slots_filter
from thetaweave.llm.store import materialize
from thetaweave.llm.suffix_array import permuted_prefixes, suffix_array
from thetaweave.llm.textkernel import U64, Texts, chunks, keys, mix, runs

WINDOW, GRAM, RANGES = 400, 128, 2
REACH = WINDOW - GRAM + 1
WIDE = -(-REACH // RANGES)
SEGMENT = 1 << 20
SHARD_BYTES = 1 << 20
CROWD = 2000
PLACE = U64((1 << 24) - 1)

_TABLES: dict = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd number and of its inverse modulo 2^64."""
    if len(_TABLES.get("pow", ())) < n:
        base = int(keys(1, 77)[0])
        for name, b in (("pow", base), ("inv", pow(base, -1, 1 << 64))):
            out = np.full(n, U64(b))
            out[0] = 1
            np.multiply.accumulate(out, out=out)
            _TABLES[name] = out
    return _TABLES["pow"][:n], _TABLES["inv"][:n]


class Blocks:
    """Hashes of any block of some bytes, from prefix sums."""

    def __init__(self, data: np.ndarray, seed: int):
        up, self.down = powers(len(data) + 1)
        self.sums = np.zeros(len(data) + 1, U64)
        np.cumsum(keys(256, seed)[data] * up[:-1], out=self.sums[1:])

    def at(self, start: np.ndarray, length) -> np.ndarray:
        return mix((self.sums[start + length] - self.sums[start]) * self.down[start] + np.asarray(length).astype(U64) * U64(0x9E3779B97F4A7C15))

    def every(self, length: int) -> np.ndarray:
        return mix((self.sums[length:] - self.sums[:-length]) * self.down[: len(self.sums) - length])


def window_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every w neighbours, from running minima of blocks both ways."""
    n = len(x) - w + 1
    if n <= 0:
        return x[:0]
    pad = -len(x) % w
    whole = np.concatenate([x, np.full(pad, np.iinfo(x.dtype).max, x.dtype)]).reshape(-1, w)
    ahead = np.minimum.accumulate(whole, axis=1).ravel()
    behind = np.minimum.accumulate(whole[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[:n], ahead[w - 1 : w - 1 + n])


def segments(texts: Texts):
    """(row, first byte in the text, bytes) for texts as they are or, if long, in overlapping parts."""
    for i, (a, b) in enumerate(zip(texts.offs[:-1].tolist(), texts.offs[1:].tolist())):
        at = a
        while True:
            to = min(b, at + SEGMENT + WINDOW - 1)
            yield i, at - a, texts.data[at:to]
            at += SEGMENT
            if to == b:
                break


def joined_segments(texts: Texts, limit: int = SEGMENT):
    """Segments of at least WINDOW bytes in lots of bounded size: (rows, bases, Texts)."""
    lot, size = [], 0
    for row, base, data in segments(texts):
        if len(data) >= WINDOW:
            lot.append((row, base, data))
            size += len(data)
        if size >= limit:
            yield _lot(lot)
            lot, size = [], 0
    if lot:
        yield _lot(lot)


def _lot(lot):
    offs = np.concatenate([[0], np.cumsum([len(x[2]) for x in lot])])
    return np.array([x[0] for x in lot]), np.array([x[1] for x in lot], np.int64), Texts(np.concatenate([x[2] for x in lot]), offs)


def block_of(offset_range: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of an offset range: how far before the anchor its shared block starts, and the block's length."""
    lo = offset_range * WIDE
    hi = np.minimum(lo + WIDE - 1, REACH - 1)
    return lo, WINDOW - (hi - lo)


def pieces_of(texts: Texts) -> tuple[np.ndarray, ...]:
    """(segment, start, windows, anchor offset, key, piece hash) of every piece, in order."""
    data, offs = texts.data, texts.offs
    blocks = Blocks(data, 31)
    grams = blocks.every(GRAM)
    place = np.arange(len(grams)).astype(U64)
    low = window_min((grams & ~PLACE) | (PLACE - place), REACH)
    start = np.arange(len(low))
    owner = np.searchsorted(offs, start, side="right") - 1
    start = start[start + WINDOW <= offs[owner + 1]]
    anchor = (PLACE - (low[start] & PLACE)).astype(np.int64)
    section = (anchor - start) // WIDE
    new = np.ones(len(start), bool)
    new[1:] = (start[1:] != start[:-1] + 1) | (anchor[1:] != anchor[:-1]) | (section[1:] != section[:-1])
    head = np.flatnonzero(new)
    many = np.diff(np.r_[head, len(start)])
    first, anchor, section = start[head], anchor[head], section[head]
    lead, length = block_of(section)
    key = mix(blocks.at(anchor - lead, length) ^ (section.astype(U64) * U64(0xC2B2AE3D27D4EB4F)))
    piece = mix(Blocks(data, 32).at(first, many + WINDOW - 1) + (anchor - first).astype(U64))
    seg = np.searchsorted(offs, first, side="right") - 1
    return seg, first - offs[seg], many, anchor - first, key, piece


def seeds(plain: DataFrame) -> DataFrame:
    """(key, ph, d, t, s, w, a) of every piece."""

    def run(batches):
        for batch, texts in chunks(batches, limit=SEGMENT):
            d, t = (batch.column(c).to_numpy(zero_copy_only=False) for c in (0, 1))
            for rows, bases, lot in joined_segments(texts):
                seg, start, many, off, key, piece = pieces_of(lot)
                own = rows[seg]
                cols = [key.view(np.int64), piece.view(np.int64), d[own], t[own], start + bases[seg], many.astype(np.int32), off.astype(np.int32)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["key", "ph", "d", "t", "s", "w", "a"])

    return plain.select("d", "t", "text").mapInArrow(run, "key long, ph long, d long, t long, s long, w int, a int")


def fetch(plain: DataFrame, asks: DataFrame) -> DataFrame:
    """asks(key, cnt, d, t, s, w, a) with the bytes of each piece."""
    some, _ = among(plain, asks.select("d"))
    lists = asks.groupBy("d").agg(F.collect_list(F.struct("key", "cnt", "t", "s", "w", "a")).alias("asks")).withColumnRenamed("d", "v")
    schema = "key long, cnt long, d long, t long, s long, w int, a int, bytes binary"

    def run(batches):
        for batch, texts in chunks(batches):
            d, t, asks = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(3).to_pylist()
            rows = []
            for i in range(texts.n):
                own = [a for a in asks[i] if a["t"] == t[i]]
                if own:
                    raw = texts.raw(i)
                    rows += [(a["key"], a["cnt"], d[i], t[i], a["s"], a["w"], a["a"], raw[a["s"] : a["s"] + a["w"] + WINDOW - 1]) for a in own]
            yield as_batch(rows)

    return some.join(lists, F.col("d") == F.col("v")).select("d", "t", "text", "asks").mapInArrow(run, schema)


def as_batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64()] * 5 + [pa.int32()] * 2 + [pa.binary()]
    cols = list(zip(*rows)) or [[]] * 8
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["key", "cnt", "d", "t", "s", "w", "a", "bytes"])


def narrowed(pieces: DataFrame, width: int) -> DataFrame:
    """Pieces cut where the offset range of this width changes, under the hash of the block that range shares."""
    schema = "key long, cnt long, d long, t long, s long, w int, a int, bytes binary"

    def run(batches):
        for batch in batches:
            rows = []
            for p in batch.to_pylist():
                j = 0
                while j < p["w"]:
                    section = (p["a"] - j) // width
                    n = min(p["w"] - j, p["a"] - j - section * width + 1)
                    lead, span = section * width, WINDOW - width + 1
                    at = p["a"] - lead
                    block = p["bytes"][max(at, 0) : at + span]
                    key = int.from_bytes(hashlib.blake2b(block, digest_size=8, salt=section.to_bytes(8, "little"), person=p["key"].to_bytes(8, "little", signed=True)).digest(), "little", signed=True)
                    rows.append((key, p["cnt"], p["d"], p["t"], p["s"] + j, n, p["a"] - j, p["bytes"][j : j + n + WINDOW - 1]))
                    j += n
            yield as_batch(rows)

    return pieces.mapInArrow(run, schema)


def ties(texts: list[bytes], windows: list[int], weights: list[int]) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each piece, the runs of its windows that some piece repeats."""
    lens = np.array([len(x) for x in texts])
    heads = np.concatenate([[0], np.cumsum(lens + 1)])
    s = np.ones(int(heads[-1]) + 1, np.int32)
    inside = np.ones(int(heads[-1]), bool)
    inside[heads[1:] - 1] = False
    s[:-1][inside] = np.frombuffer(b"".join(texts), np.uint8).astype(np.int32) + 2
    s[-1] = 0
    order = suffix_array(s)
    shared = permuted_prefixes(s, order)
    group = np.cumsum(shared[order] < WINDOW)
    weight = np.zeros(len(s), np.int64)
    for h, n, w in zip(heads[:-1].tolist(), windows, weights):
        weight[h : h + n] = w
    total = np.bincount(group, weights=weight[order])
    again = np.zeros(len(s), bool)
    again[order] = total[group] >= 2
    again &= weight > 0
    return [runs(again[h : h + n]) for h, n in zip(heads[:-1].tolist(), windows)]


def tied(pieces: DataFrame) -> DataFrame:
    """(d, t, lo, hi): byte spans of single pieces that some window of their key repeats."""
    dealt = pieces.repartition("key").sortWithinPartitions("key")

    def solve(rows):
        if len(rows) < 2:
            return None
        found = ties([r["bytes"] for r in rows], [r["w"] for r in rows], [r["cnt"] for r in rows])
        out = [(r["d"], r["t"], r["s"] + lo, r["s"] + hi - 1 + WINDOW) for r, (a, b) in zip(rows, found) if r["cnt"] == 1 for lo, hi in zip(a.tolist(), b.tolist())]
        cols = list(zip(*out)) or [[]] * 4
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["d", "t", "lo", "hi"])

    def run(batches):
        lot, size, group = [], 0, []
        for batch in batches:
            for r in batch.select(["key", "cnt", "d", "t", "s", "w", "bytes"]).to_pylist():
                if group and r["key"] != group[0]["key"]:
                    if len(group) > 1:  # a key whose other pieces are elsewhere has nothing to tie
                        lot += group
                        size += sum(len(g["bytes"]) for g in group)
                    group = []
                    if size >= SHARD_BYTES:
                        yield solve(lot)
                        lot, size = [], 0
                group.append(r)
        if len(group) > 1:
            lot += group
        if len(lot) > 1:
            yield solve(lot)

    return dealt.mapInArrow(run, "d long, t long, lo long, hi long")


def repeats(plain: DataFrame) -> DataFrame:
    """(d, t, lo, hi): byte spans of repeated windows, for texts given as d, t (their hash), text."""
    # Written down, so that both sides of the join are plain exchanges, whose crowded keys Spark splits.
    often = materialize(seeds(plain).groupBy("key").agg(F.count("*").alias("n")).where("n >= 2").select(F.col("key").alias("k")), "often")
    met = materialize(seeds(plain).join(often, F.col("key") == F.col("k"), "left_semi"), "met")
    kinds = materialize(met.groupBy("key", "ph").agg(F.count("*").alias("cnt"), F.min(F.struct("d", "t", "s", "w", "a")).alias("rep")), "kinds")
    mixed = kinds.groupBy("key").agg(F.count("*").alias("kinds")).where("kinds >= 2").select("key")
    same = kinds.where("cnt >= 2").select(F.col("key").alias("k"), F.col("ph").alias("p"))
    whole = met.join(same, (F.col("key") == F.col("k")) & (F.col("ph") == F.col("p")), "left_semi").select("d", "t", F.col("s").alias("lo"), (F.col("s") + F.col("w") + WINDOW - 1).alias("hi"))
    asks = materialize(kinds.join(mixed, "key").select("key", "cnt", "rep.*"), "asks")
    pieces = materialize(fetch(plain, asks), "pieces")
    done, width = None, WIDE
    while width > 1:
        crowded = pieces.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > CROWD).select("key")
        if not crowded.take(1):
            break
        width = -(-width // 2)
        calm = pieces.join(crowded, "key", "left_anti")
        done = calm if done is None else done.unionByName(calm)
        # A narrower piece may lose all its partners; the tie step leaves keys of one piece alone.
        finer = narrowed(pieces.join(crowded, "key", "left_semi"), width)
        same_bytes = finer.groupBy("key", "bytes", "w", "a").agg(F.sum("cnt").alias("cnt"), F.collect_list(F.struct("d", "t", "s")).alias("at")) if width == 1 else None
        pieces = materialize(finer, "pieces") if same_bytes is None else materialize(finer.join(same_bytes.where("cnt >= 2").select("key").distinct(), "key", "left_semi"), "pieces")
    if width == 1:  # single windows: equal keys are equal windows
        extra = pieces.select("d", "t", F.col("s").alias("lo"), (F.col("s") + WINDOW).alias("hi"))
        return whole.unionByName(tied(done)).unionByName(extra)
    return whole.unionByName(tied(pieces if done is None else done.unionByName(pieces)))


def deduplicate(docs: DataFrame, with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept_bytes) of every row of docs."""
    source = docs.select("doc_id", F.coalesce("doc_id", F.lit(LAST_ID)).alias("d"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("t"), "text")
    plain = source.select("d", "t", "text")
    cuts = materialize(repeats(plain), "cuts")
    held = docs.sparkSession.sparkContext.broadcast(slots_filter(cuts.select("d"), "d"))
    slot = F.pmod(F.xxhash64("d"), F.lit(1 << FILTER_BITS)).cast("int")
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept_bytes binary" if with_text else "")
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"] + ["kept_bytes"] * with_text

    def close(ids, rows):
        cols = list(zip(*rows)) or [[]] * 5
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
        made = [ids, *(pa.array(c, k) for c, k in zip(cols, kinds))]
        return pa.RecordBatch.from_arrays(made[: len(names)], names)

    def row(raw: bytes, spans: list[tuple[int, int]]):
        kept, at, n = [], 0, 0
        for lo, hi in sorted(spans):
            if n == 0 or lo > at:
                kept.append(raw[at:lo])
                n += 1
            at = max(at, hi)
        kept.append(raw[at:])
        left = b"".join(kept)
        return len(raw), len(raw) - len(left), n, hashlib.sha256(left).hexdigest(), left

    def untouched(batches):
        for batch in batches:
            s = batch.column(2).to_numpy(zero_copy_only=False)
            clean = batch.filter(pa.array(~(held.value[s >> 3] >> (s & 7) & 1).astype(bool)))
            for part, texts in chunks(iter([clean])):
                yield close(part.column(0), [row(texts.raw(i), []) for i in range(texts.n)])

    def touched(batches):
        for batch, texts in chunks(batches):
            t, lists = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            yield close(batch.column(0), [row(texts.raw(i), [(c["lo"], c["hi"]) for c in lists[i] or () if c["t"] == t[i]]) for i in range(texts.n)])

    some, _ = among(source, cuts.select("d"))
    lists = cuts.distinct().groupBy("d").agg(F.collect_list(F.struct("t", "lo", "hi")).alias("cuts")).withColumnRenamed("d", "v")
    hit = some.join(lists, F.col("d") == F.col("v"), "left").select("doc_id", "text", "t", "cuts").mapInArrow(touched, schema)
    rest = source.select("doc_id", "text", slot.alias("s")).mapInArrow(untouched, schema)
    return rest.unionByName(hit)
