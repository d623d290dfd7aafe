"""Exact similarity join on sets of word shingles, as components of linked documents.

Texts with equal sets meet by content address.  For the others:

1. Prefixes.  Two sets with Jaccard similarity of at least 0.8 share one of the first
   n - ceil(0.8 n) + 1 shingles of each, in any fixed order.  The order puts shingles that
   many prefixes hold last, so that a shared passage doesn't bring its holders together.
2. Size-banded tiles.  The holders of a prefix shingle, in order of set size, are compared tile
   by tile, only within the size ratio that the threshold allows, by hashed parity bitmaps: the
   number of bits in which two bitmaps differ is a lower bound of the symmetric difference, so
   it bounds the overlap from above.
3. What passes is decided by intersecting the two sorted arrays of shingle hashes.

Links inside one component need not all be tried: two rounds try one partner for each
member, and a last round tries every passing pair whose components still differ, so no link
between components is lost.

Defined results: null and empty texts have an empty set and stand alone; repeated rows are
equal sets; equal shingle sets link even if the texts differ.  Shingles are compared by 64-bit
hashes, inside one pair of sets at a time; sets are addressed by 64-bit hashes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.llm.components import components
from thetaweave.llm.shingles import SHINGLE, set_ids, shingle_sets
from thetaweave.llm.store import forget, fresh, materialize
from thetaweave.llm.textkernel import chunks, mix, released, signed

PERCENT = 80
HOT = 64
MOST_HOT = 2_000_000
TILE = 512
ROUNDS = 2
FILTER_BITS = 24


def prefix_length(n: np.ndarray, percent: int = PERCENT) -> np.ndarray:
    return np.where(n > 0, n - (n * percent + 99) // 100 + 1, 0)


def parity_bits(values: np.ndarray, first: np.ndarray) -> list[bytes]:
    """Each set as a bitmap in which every shingle flips one bit; about a bit for each shingle."""
    out = []
    for lo, hi in zip(first[:-1].tolist(), first[1:].tolist()):
        bits = 256
        while bits < hi - lo and bits < 1 << 15:
            bits *= 2
        flips = np.bincount((values[lo:hi] & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
        out.append(np.packbits(flips.astype(np.uint8), bitorder="little").tobytes())
    return out


def folded(bits: list[bytes], width: int) -> np.ndarray:
    """Bitmaps of one width in words; a wider one is folded by xor, which keeps the bound."""
    out = np.zeros((len(bits), width // 8), np.uint64)
    for i, b in enumerate(bits):
        out[i] = np.bitwise_xor.reduce(np.frombuffer(b, np.uint64).reshape(-1, width // 8), axis=0)
    return out


def may_link(na, nb, differ, percent: int = PERCENT):
    """Whether sets of these sizes that differ in at least so many shingles can be similar enough."""
    most = na + nb
    return (2 * most - (most + differ)) * 100 >= percent * (most + differ)


def text_hash():
    return F.xxhash64(F.coalesce("text", F.lit("")))


def sets_of(docs: DataFrame) -> DataFrame:
    """doc_id, hash of the text, n_shingles, vid (content address of the set) and its bitmap."""

    def run(batches):
        for batch, texts in chunks(batches):
            values, first = shingle_sets(texts)
            cols = [batch.column(0), batch.column(2), pa.array(np.diff(first)), pa.array(signed(set_ids(values, first))), pa.array(parity_bits(values, first), pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "t", "n_shingles", "vid", "bits"])

    return docs.select("doc_id", "text", text_hash().alias("t")).mapInArrow(run, "doc_id long, t long, n_shingles long, vid long, bits binary")


def prefixes(docs: DataFrame, hot, slots_only: bool) -> DataFrame:
    """A row for each set and prefix shingle, common ones (by the high half of the hash) last.

    With slots_only: just those high halves, of prefixes longer by a third, to find what is common.
    """

    def run(batches):
        common = hot.value if hot is not None else np.zeros(0, np.uint32)
        for _, texts in chunks(batches):
            values, first = shingle_sets(texts)
            sizes = np.diff(first)
            take = prefix_length(sizes)
            owner = np.repeat(np.arange(len(sizes)), sizes)
            if slots_only:
                take = np.minimum(take * 4 // 3 + 1, sizes)
            elif len(common):
                slot = (values >> np.uint64(32)).astype(np.uint32)
                near = np.minimum(np.searchsorted(common, slot), len(common) - 1)
                order = np.lexsort((common[near] == slot, owner))  # stable: by hash inside each kind
                values = values[order]
            rank = np.arange(len(values)) - np.repeat(first[:-1], sizes)
            keep = rank < take[owner]
            if slots_only:
                slot, count = np.unique((values[keep] >> np.uint64(32)).astype(np.int64), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(slot), pa.array(count)], ["slot", "c"])
            else:
                vid = signed(set_ids(values, first)) if len(sizes) else np.zeros(0, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(signed(values[keep])), pa.array(sizes[owner[keep]].astype(np.int32)), pa.array(vid[owner[keep]])], ["key", "n", "vid"])

    return docs.select("text").mapInArrow(run, "slot long, c long" if slots_only else "key long, n int, vid long")


def common_slots(docs: DataFrame):
    """Slots that more than HOT prefixes hold, at most MOST_HOT of them: a longer list only speeds the join, no list changes its result."""
    counts = prefixes(docs, None, True).groupBy("slot").agg(F.sum("c").alias("c")).where(F.col("c") > HOT)
    counts = materialize(counts, "common")
    floor = HOT
    while counts.where(F.col("c") > floor).count() > MOST_HOT:
        floor *= 2
    found = counts.where(F.col("c") > floor).select("slot").toArrow()["slot"].to_numpy()
    return docs.sparkSession.sparkContext.broadcast(np.sort(found).astype(np.uint32))


def shared(rows: DataFrame) -> DataFrame:
    """Of (key, vid) or (key, n, vid), the distinct rows whose key another vid holds.

    With sizes n: whose key another vid holds at a size within the ratio that the threshold
    allows; in order of size, that is so only if it holds for a neighbour.  Rows come dealt and
    sorted by key, and one row is carried on from batch to batch.
    """
    names = [c for c in ("key", "n", "vid") if c in rows.columns]
    dealt = rows.select(names).repartition("key").sortWithinPartitions(*names)

    def run(batches):
        held, open_ = None, False  # the last row, and whether it is already known to be shared
        for batch in batches:
            cols = [batch.column(c).to_numpy(zero_copy_only=False) for c in range(len(names))]
            if not len(cols[0]):
                continue
            lead = held is not None
            if lead:
                cols = [np.concatenate([h, c]) for h, c in zip(held, cols)]
            key, vid = cols[0], cols[-1]
            new = np.ones(len(key), bool)
            new[1:] = (key[1:] != key[:-1]) | (vid[1:] != vid[:-1])
            cols = [c[new] for c in cols]
            key = cols[0]
            meets = key[1:] == key[:-1]
            if len(names) == 3:
                n = cols[1].astype(np.int64)
                meets &= may_link(n[1:], n[:-1], n[1:] - n[:-1])
            keep = np.zeros(len(key), bool)
            keep[1:] |= meets
            keep[:-1] |= meets
            keep[0] |= lead and open_
            held, open_ = [c[-1:] for c in cols], bool(keep[-1])
            yield pa.RecordBatch.from_arrays([pa.array(c[:-1][keep[:-1]]) for c in cols], names)
        if held is not None and open_:
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in held], names)

    return dealt.mapInArrow(released(run), ", ".join(f"{c} {'int' if c == 'n' else 'long'}" for c in names))


def tiles(members: DataFrame, seed: int, every: bool) -> DataFrame:
    """Pairs (a, b) of members of one key that pass the bitmap bound and are in different components.

    members: key, vid, n, bits, comp.  Unless every: for each member one passing partner of
    lower rank in a random order, and a row (a, a) for each member that has any partner.
    """
    dealt = members.select("key", "n", "vid", "comp", "bits").repartition("key").sortWithinPartitions("key", "n", "vid")

    class Rows:
        def __init__(self, key, n, vid, comp, bits):
            self.key, self.n, self.vid, self.comp, self.bits = key, n, vid, comp, bits
            self.rank = mix(vid.view(np.uint64) ^ np.uint64(seed * 7919 + 13))

        def part(self, lo, hi):
            return Rows(self.key[lo:hi], self.n[lo:hi], self.vid[lo:hi], self.comp[lo:hi], self.bits[lo:hi])

    def passing(x: Rows, i, y: Rows, j):
        """Of index pairs, those that pass."""
        ok = (x.comp[i] != y.comp[j]) & may_link(x.n[i], y.n[j], np.abs(x.n[i] - y.n[j]))
        i, j = i[ok], j[ok]
        got = []
        wx, wy = np.array([len(b) for b in x.bits]), np.array([len(b) for b in y.bits])
        width = np.minimum(wx[i], wy[j])
        for w in np.unique(width):
            at = np.flatnonzero(width == w)
            ui, ri = np.unique(i[at], return_inverse=True)
            uj, rj = np.unique(j[at], return_inverse=True)
            bx, by = folded([x.bits[q] for q in ui], int(w)), folded([y.bits[q] for q in uj], int(w))
            for lo in range(0, len(at), 1 << 16):
                differ = np.bitwise_count(bx[ri[lo : lo + (1 << 16)]] ^ by[rj[lo : lo + (1 << 16)]]).sum(axis=1, dtype=np.int64)
                sub = at[lo : lo + (1 << 16)]
                got.append(sub[may_link(x.n[i[sub]], y.n[j[sub]], differ)])
        at = np.concatenate(got) if got else np.zeros(0, np.int64)
        return i[at], j[at]

    def told(x: Rows, i, y: Rows, j):
        a, b = x.vid[i], y.vid[j]
        if not every and len(a):
            ra, rb = x.rank[i], y.rank[j]
            high, low = np.where(ra > rb, a, b), np.where(ra > rb, b, a)
            group = np.where(ra > rb, x.key[i], y.key[j])
            order = np.lexsort((np.minimum(ra, rb), high, group))
            new = np.ones(len(order), bool)
            new[1:] = (high[order][1:] != high[order][:-1]) | (group[order][1:] != group[order][:-1])
            own = np.unique(np.concatenate([a, b]))
            a, b = np.concatenate([high[order][new], own]), np.concatenate([low[order][new], own])
        pairs = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)]), axis=1)
        return pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1])], ["a", "b"])

    def run(batches):
        held: Rows | None = None  # rows of the last key, which may go on
        near: list[Rows] = []  # earlier tiles of that key, within reach of its next sizes

        def small(rows: Rows):
            """All pairs inside each key of rows, no key with more than TILE of them."""
            heads = np.flatnonzero(np.diff(rows.key, prepend=rows.key[0] - 1 if len(rows.key) else 0))
            size = np.diff(np.r_[heads, len(rows.key)])
            left = np.repeat(heads + size, size) - np.arange(len(rows.key)) - 1  # partners to the right
            for lo in range(0, len(left), 1024):
                some = left[lo : lo + 1024]
                i = np.repeat(np.arange(lo, lo + len(some)), some)
                j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(some) - some, some)
                yield told(rows, *(p := passing(rows, i, rows, j))[:1], rows, p[1])

        def large(tile: Rows):
            """One more tile of a long key, against itself and the tiles in reach."""
            nonlocal near
            near = [t for t in near if may_link(t.n[-1], tile.n[0], abs(int(tile.n[0]) - int(t.n[-1])))]
            i, j = np.triu_indices(len(tile.n), 1)
            yield told(tile, *(p := passing(tile, i, tile, j))[:1], tile, p[1])
            for t in near:
                i, j = (q.ravel() for q in np.indices((len(t.n), len(tile.n))))
                yield told(t, *(p := passing(t, i, tile, j))[:1], tile, p[1])
            near.append(tile)

        def close(rows: Rows | None):
            nonlocal near
            if rows is not None and len(rows.n):
                yield from large(rows) if near else small(rows)
            near = []

        for batch in batches:
            if not batch.num_rows:
                continue
            key, n, vid, comp = (batch.column(c).to_numpy(zero_copy_only=False) for c in range(4))
            bits = batch.column(4).to_pylist()
            if held is not None:
                key, n, vid, comp, bits = np.r_[held.key, key], np.r_[held.n, n], np.r_[held.vid, vid], np.r_[held.comp, comp], held.bits + bits
            rows = Rows(key, n, vid, comp, bits)
            heads = np.r_[np.flatnonzero(np.diff(rows.key)) + 1, len(rows.key)].tolist()
            at, lot = 0, 0  # lot: from here on, whole short keys wait to be done together
            for end in heads:
                last = end == len(rows.key)
                if at == 0 and near and not last:
                    yield from close(rows.part(0, end))
                    lot = end
                elif end - at > TILE or (at == 0 and near):
                    if lot < at:
                        yield from small(rows.part(lot, at))
                    lot = at
                    while end - lot > TILE:
                        yield from large(rows.part(lot, lot + TILE))
                        lot += TILE
                    if not last:
                        yield from close(rows.part(lot, end))
                        lot = end
                elif last:
                    if lot < at:
                        yield from small(rows.part(lot, at))
                    lot = at
                at = end
            held = rows.part(lot, len(rows.key))
        yield from close(held)

    return dealt.mapInArrow(released(run), "a long, b long").distinct()


def slot_bits(rows: DataFrame, slot) -> np.ndarray:
    """A fixed-size bitmap of the slots (below 2 ** FILTER_BITS) that occur in rows."""
    marked = rows.select((slot + 1).alias("s")).groupBy(F.bitmap_bucket_number("s").alias("k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("s")).alias("bits")).collect()
    out = np.zeros(1 << FILTER_BITS - 3, np.uint8)
    for r in marked:
        lo = (r.k - 1) * 4096
        part = np.frombuffer(bytes(r.bits), np.uint8)[: len(out) - lo] if lo < len(out) else np.zeros(0, np.uint8)
        out[lo : lo + len(part)] |= part
    return out


def slots_filter(ids: DataFrame, col: str) -> np.ndarray:
    """A fixed-size bitmap of hashed ids: what it rejects isn't among them."""
    return slot_bits(ids, F.pmod(F.xxhash64(col), F.lit(1 << FILTER_BITS)))


def arrays_of(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(vid, shingles): the sorted hashes of the sets in wanted(vid, rep), read from their first documents."""
    spark = docs.sparkSession
    doc_ids = spark.sparkContext.broadcast(slots_filter(wanted.select("rep"), "rep"))
    slot = F.pmod(F.xxhash64("doc_id"), F.lit(1 << FILTER_BITS)).cast("int")

    def run(batches):
        for batch in batches:
            s = batch.column(2).to_numpy(zero_copy_only=False)
            some = batch.filter(pa.array((doc_ids.value[s >> 3] >> (s & 7) & 1).astype(bool)))
            for part, texts in chunks(iter([some])):
                values, first = shingle_sets(texts)
                cut = [values[a:b].tobytes() for a, b in zip(first[:-1], first[1:])]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(signed(set_ids(values, first))), pa.array(cut, pa.binary())], ["doc_id", "v", "shingles"])

    found = docs.select("doc_id", "text", slot.alias("s")).mapInArrow(run, "doc_id long, v long, shingles binary")
    return found.join(wanted, (F.col("v") == F.col("vid")) & F.col("doc_id").eqNullSafe(F.col("rep"))).select("vid", "shingles")


def arrays_in(column):
    """The 64-bit arrays of a binary column without NULLs, as views of its buffer."""
    if not len(column):
        return
    _, offs, data = column.buffers()
    offs = np.frombuffer(offs, np.int32)[column.offset : column.offset + len(column) + 1].tolist()
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    for lo, hi in zip(offs, offs[1:]):
        yield data[lo:hi].view(np.uint64)


def verified(pairs: DataFrame, arrays: DataFrame) -> DataFrame:
    """The pairs whose sets are similar enough, by merging their sorted arrays."""

    def run(batches):
        for batch in batches:
            a, b = batch.column(0), batch.column(1)
            keep = []
            for u, v in zip(arrays_in(batch.column(2)), arrays_in(batch.column(3))):
                both = np.concatenate([u, v])
                both.sort(kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                keep.append(100 * common >= PERCENT * (len(u) + len(v) - common))
            keep = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([a.filter(keep), b.filter(keep)], ["a", "b"])

    left = arrays.select(F.col("vid").alias("a"), F.col("shingles").alias("x"))
    right = arrays.select(F.col("vid").alias("b"), F.col("shingles").alias("y"))
    return pairs.where("a != b").join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(released(run), "a long, b long").distinct()


def join(docs: DataFrame, with_hash: bool = False) -> DataFrame:
    """doc_id, n_shingles, component_id (and t, the hash of the text) for every row of docs."""
    sets = materialize(sets_of(docs), "sets")
    least = F.min("doc_id").alias("rep")
    vertices = materialize(sets.where("n_shingles > 0").groupBy("vid").agg(least, F.first("n_shingles").alias("n"), F.first("bits").alias("bits")), "vertices")
    members = materialize(shared(prefixes(docs, common_slots(docs), False)), "members").select("key", "vid").join(vertices.select("vid", "n", "bits"), "vid")
    members = members.withColumn("comp", F.col("vid"))
    found = arrays = inside = None
    for turn in range(ROUNDS + 1):
        pairs = materialize(tiles(members, turn, every=turn == ROUNDS), "pairs")
        if turn == 0:
            wanted = materialize(pairs.where("a = b").select(F.col("a").alias("vid")).join(vertices.select("vid", "rep"), "vid"), "wanted")
            arrays = materialize(arrays_of(docs, wanted), "arrays")
            inside = materialize(members.drop("comp").join(wanted.select("vid"), "vid", "left_semi"), "members")
        links = verified(pairs, arrays)
        # Earlier links count as the stars that they contract to.
        known = links if found is None else links.unionByName(found.where("vertex != comp").select(F.col("comp").alias("a"), F.col("vertex").alias("b")))
        last, found = found, components(known)
        forget(pairs, *([last] if last is not None else []))
        members = inside.join(found.withColumnRenamed("vertex", "vid"), "vid", "left").withColumn("comp", F.coalesce("comp", "vid"))
    forget(arrays, wanted, inside)
    root = vertices.select("vid", "rep").join(found.withColumnRenamed("vertex", "vid"), "vid", "left").withColumn("comp", F.coalesce("comp", "vid"))
    smallest = root.groupBy("comp").agg(F.min("rep").alias("component_id"))
    named = root.join(smallest, "comp").select(F.col("vid").alias("_v"), "component_id")
    done = sets.select("doc_id", "t", "n_shingles", "vid").join(named, F.col("vid") == F.col("_v"), "left")
    return done.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"), *["t"] * with_hash)


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of docs, all columns, that stay when of each component only the smallest doc_id stays.

    Most rows are in no doubt: a fixed-size bitmap of the ids that go, and of ids that occur more
    than once, passes them in place.  Only the rest, a few of which the bitmap takes by chance,
    are dealt by id.  Equal rows of one id are one document; null ids stay.  Rows of one id with
different texts are judged apart.
    """
    spark = docs.sparkSession
    found = materialize(join(docs, with_hash=True), "groups")
    gone = found.where("doc_id != component_id").select("doc_id", "t").distinct()
    often = found.groupBy("doc_id").count().where("count > 1 and doc_id is not null").select("doc_id")
    unsure = materialize(gone.select("doc_id").unionByName(often).distinct(), "unsure")
    held = spark.sparkContext.broadcast(slots_filter(unsure, "doc_id"))
    slot, gone_id, gone_text = fresh(docs.columns, "_slot"), fresh(docs.columns, "_gone"), fresh(docs.columns, "_gone_text")
    marked = docs.withColumn(slot, F.pmod(F.xxhash64("doc_id"), F.lit(1 << FILTER_BITS)).cast("int"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)

    def part(inside: bool):
        def run(batches):
            for batch in batches:
                s = batch.column(batch.num_columns - 1).to_numpy(zero_copy_only=False)
                yield batch.filter(pa.array((held.value[s >> 3] >> (s & 7) & 1).astype(bool) == inside)).select(range(batch.num_columns - 1))

        return marked.mapInArrow(released(run), schema)

    rest = part(True).join(gone.select(F.col("doc_id").alias(gone_id), F.col("t").alias(gone_text)), (F.col("doc_id") == F.col(gone_id)) & (text_hash() == F.col(gone_text)), "left_anti")
    return part(False).unionByName(rest.dropDuplicates(["doc_id", "text"]))
