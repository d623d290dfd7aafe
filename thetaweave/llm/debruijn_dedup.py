"""Removal of repeated word spans by compacting a de Bruijn graph.

Nodes are runs of 12 words, edges runs of 13.  Equal texts are one text, held by its least
doc_id; later copies go as a whole.  Every edge contains one smallest 5-word hash, its gram:
edges whose gram stays in one text are left out before any edge is made.

Edges that follow each other with one gram make a piece.  Pieces meet under their gram; what
equals an earlier piece repeats it edge by edge.  Only the first holders of different pieces
under one gram are taken apart into edges, and each edge is joined to its first occurrence
(least doc_id, then place), the source coordinate.  Where two stretches of a document meet, they meet in
a node; joins count the ways into and out of every node, and stretches that continue each other through
nodes of one way in and one way out are a nonbranching path.  It compacts to
(start, stop, source document, source start).  A hash of the words is then computed at both
coordinates and must agree.  What a verified path covers is removed, at each place of the
document where one of its edges starts.

Defined results: null and empty texts have no words; the hash of no words is that of the empty
string; rows with the same doc_id don't repeat each other, as none has the smaller id; a null
id counts as larger than all others.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from thetaweave.llm.decontaminate import sliding_min
from thetaweave.llm.jaccard_join import FILTER_BITS, shared, slots_filter
from thetaweave.llm.store import materialize
from thetaweave.llm.textkernel import BLANK_WORDS, Words, chunks, cover, hash_words, keys, mix, ngrams, signed, split_words, within

SPAN = 13
GRAM = 5
LAST_ID = 2**63 - 1


def minima(words: Words, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each span: whether it lies in one text, and its smallest gram."""
    ok = within(words, SPAN)
    grams = ngrams(hashes, GRAM)
    if not len(ok):
        return ok, grams[:0]
    return ok, sliding_min(grams, SPAN - GRAM + 1)


def seeds(texts_: DataFrame) -> DataFrame:
    """(key, vid): the gram of some edge, and the text that holds it."""

    def run(batches):
        for batch, texts in chunks(batches):
            words = split_words(texts, BLANK_WORDS)
            ok, low = minima(words, hash_words(words))
            doc = words.doc[: len(ok)]
            new = ok.copy()
            new[1:] &= (low[1:] != low[:-1]) | (doc[1:] != doc[:-1])
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([pa.array(signed(low[new])), pa.array(ids[doc[new]])], ["key", "vid"])

    return texts_.select("t", "text").mapInArrow(run, "key long, vid long")


def pieces(plain: DataFrame, lists: DataFrame) -> DataFrame:
    """(key, ph, d, t, pos, edges): runs of edges with one repeated gram, in texts of lists(v, t0, keys)."""

    def run(batches):
        for batch, texts in chunks(batches):
            words = split_words(texts, BLANK_WORDS)
            hashes = hash_words(words)
            ok, low = minima(words, hashes)
            known = np.unique(batch.column(3).flatten().to_numpy(zero_copy_only=False))
            at = np.flatnonzero(ok)
            value = signed(low[at])
            near = np.minimum(np.searchsorted(known, value), len(known) - 1)
            at = at[known[near] == value]
            if not len(at):
                continue
            doc, gram = words.doc[at], signed(low[at])
            edge = ngrams(hashes, SPAN, 1)[at]
            new = np.ones(len(at), bool)
            new[1:] = (at[1:] != at[:-1] + 1) | (doc[1:] != doc[:-1]) | (gram[1:] != gram[:-1])
            head = np.flatnonzero(new)
            turn = keys(SPAN, 55)[np.minimum(np.arange(len(at)) - np.repeat(head, np.diff(np.r_[head, len(at)])), SPAN - 1)]
            ph = mix(np.add.reduceat(edge * turn, head) + np.diff(np.r_[head, len(at)]).astype(np.uint64))
            lists = pa.ListArray.from_arrays(pa.array(np.r_[head, len(at)].astype(np.int32)), pa.array(signed(edge)))
            d, t = (batch.column(c).to_numpy(zero_copy_only=False)[doc[head]] for c in (0, 1))
            cols = [pa.array(gram[head]), pa.array(signed(ph)), pa.array(d), pa.array(t), pa.array((at - words.first[doc])[head].astype(np.int32)), lists]
            yield pa.RecordBatch.from_arrays(cols, ["key", "ph", "d", "t", "pos", "edges"])

    joined = plain.join(lists, (F.col("d") == F.col("v")) & (F.col("t") == F.col("t0"))).select("d", "t", "text", "keys")
    return joined.mapInArrow(run, "key long, ph long, d long, t long, pos int, edges array<long>")


def met(found: DataFrame) -> DataFrame:
    """(edge, d, t, pos, n, src): repeated pieces with their first holder as src, and single edges still without one.

    Rows come dealt by gram and sorted by piece, then document; one row is held at a time.
    """
    dealt = found.repartition("key").sortWithinPartitions("key", "ph", "d", "t", "pos")
    source = pa.struct([("d", pa.int64()), ("t", pa.int64()), ("pos", pa.int32())])
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), source]
    names = ["edge", "d", "t", "pos", "n", "src"]

    def run(batches):
        key = ph = first = None
        alone = None  # the only piece of this gram so far, as edges
        out = []

        def apart(r):
            return [(e, r["d"], r["t"], r["pos"] + j, 1, None) for j, e in enumerate(r["edges"])]

        for batch in batches:
            for r in batch.to_pylist():
                if r["key"] != key:
                    key, ph, first, alone = r["key"], r["ph"], r, r
                elif r["ph"] != ph:
                    if alone is not None:
                        out += apart(alone)
                        alone = None
                    ph, first = r["ph"], r
                    out += apart(r)
                elif r["d"] != first["d"]:
                    out.append((None, r["d"], r["t"], r["pos"], len(r["edges"]), {k: first[k] for k in ("d", "t", "pos")}))
                else:  # the same document again: judged edge by edge like its first holder
                    if alone is None:
                        out += apart(r)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(list(zip(*out)) or [[]] * 6, kinds)], names)
            out = []

    return dealt.mapInArrow(run, "edge long, d long, t long, pos int, n int, src struct<d: long, t: long, pos: int>")


def paths(stretches: DataFrame) -> DataFrame:
    """(d, t, start, stop, src_d, src_t, src_start): nonbranching paths that repeat an earlier document."""
    single = stretches.where("edge is not null").select("edge", "d", "t", "pos", "n")
    # Written down, so that both sides of the join are plain exchanges, whose crowded edges Spark splits.
    held = single.groupBy("edge").agg(F.min(F.struct("d", "t", "pos")).alias("src"), F.max("d").alias("last")).where("src.d < last")
    source = materialize(held.select(F.col("edge").alias("e"), "src"), "sources")
    joined = single.join(source, F.col("edge") == F.col("e")).where("src.d < d").select("d", "t", "pos", "n", "src")
    known = stretches.where("edge is null").select("d", "t", "pos", "n", "src").unionByName(joined)
    known = materialize(known.groupBy("d", "t", "pos").agg(F.max(F.struct("n", "src")).alias("x")).select("d", "t", "pos", "x.*"), "known")
    row = W.partitionBy("d", "t").orderBy("pos")
    goes_on = known.join(nonbranching(known), ["d", "t", "pos"], "left")
    numbered = goes_on.withColumn("path", F.sum(F.when(F.col("on"), 0).otherwise(1)).over(row.rowsBetween(W.unboundedPreceding, 0)))
    return numbered.groupBy("d", "t", "path").agg(F.min("pos").alias("start"), F.max(F.col("pos") + F.col("n")).alias("stop"), F.min("src.d").alias("src_d"), F.min("src.t").alias("src_t"), F.min("src.pos").alias("src_start")).drop("path")


def nonbranching(known: DataFrame) -> DataFrame:
    """(d, t, pos, on): stretches that continue the one before them through a node of one way in and one way out.

    A node is named by its place in the source.  Where stretches meet in a document, the one leads from the
    node at its source's end to the node at the other's source's start; the graph branches where a node has
    several of either.
    """
    end = F.struct(F.col("src.d").alias("d"), F.col("src.t").alias("t"), (F.col("src.pos") + F.col("n")).alias("pos"))
    left = known.select("d", "t", (F.col("pos") + F.col("n")).alias("pos"), end.alias("leaves"))
    links = materialize(left.join(known.select("d", "t", "pos", F.col("src").alias("enters")), ["d", "t", "pos"]), "links")
    one_way = lambda here, there: links.groupBy(F.col(here).alias("node")).agg(F.min(there).alias("a"), F.max(there).alias("b")).where("a = b").select("node")
    nodes = one_way("leaves", "enters").join(one_way("enters", "leaves"), "node").select("node")
    straight = links.where("leaves = enters").select("d", "t", "pos", F.col("enters").alias("node"))
    return straight.join(nodes, "node", "left_semi").select("d", "t", "pos", F.lit(True).alias("on"))


def checksums(docs: DataFrame, asked: DataFrame) -> DataFrame:
    """asked(d, t, start, stop) with the hash of those words, as `sum`, computed from the text."""
    lists = asked.distinct().groupBy("d").agg(F.collect_list(F.struct("t", "start", "stop")).alias("asks")).withColumnRenamed("d", "v")

    def run(batches):
        for batch, texts in chunks(batches):
            words = split_words(texts, BLANK_WORDS)
            rows = []
            d, t, asks = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(3).to_pylist()
            for i in range(texts.n):
                base, data = int(words.first[i]), words.data
                for a in asks[i]:
                    if a["t"] == t[i]:
                        own = [words.raw(w) for w in range(base + a["start"], base + a["stop"] + SPAN - 1)]
                        rows.append((d[i], t[i], a["start"], a["stop"], hashlib.blake2b(b" ".join(own), digest_size=16).digest()))
            cols = list(zip(*rows)) or [[]] * 5
            kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["d", "t", "start", "stop", "sum"])

    joined = docs.join(lists, F.col("d") == F.col("v")).select("d", "t", "text", "asks")
    return joined.mapInArrow(run, "d long, t long, start int, stop int, sum binary").distinct()


def among(docs: DataFrame, ids: DataFrame):
    """docs with a column `m`, true for all whose d is in ids(d) and few others."""
    spark = docs.sparkSession
    held = spark.sparkContext.broadcast(slots_filter(ids, "d"))
    slot = F.pmod(F.xxhash64("d"), F.lit(1 << FILTER_BITS)).cast("int")
    marked = docs.withColumn("s", slot)
    schema = marked.drop("s").schema.simpleString()[7:-1].replace(":", " ")

    def run(batches):
        for batch in batches:
            s = batch.column(batch.num_columns - 1).to_numpy(zero_copy_only=False)
            yield batch.filter(pa.array((held.value[s >> 3] >> (s & 7) & 1).astype(bool))).select(range(batch.num_columns - 1))

    return marked.mapInArrow(run, schema), held


def deduplicate(docs: DataFrame, with_text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 (and kept_text) of every row of docs."""
    text = F.coalesce("text", F.lit(""))
    source = docs.select("doc_id", F.coalesce("doc_id", F.lit(LAST_ID)).alias("d"), F.xxhash64(text).alias("t"), "text")
    plain = source.select("d", "t", "text")
    # Equal texts: hash, checksum and length agree.
    classes = docs.select(F.coalesce("doc_id", F.lit(LAST_ID)).alias("d"), F.xxhash64(text).alias("t"), F.crc32(text.cast("binary")).alias("c"), F.octet_length(text).alias("o"))
    firsts = materialize(classes.groupBy("t", "c", "o").agg(F.min("d").alias("first"), F.max("d").alias("last")), "texts")
    repeated = materialize(shared(seeds(plain)), "grams")
    holders = firsts.select(F.col("t").alias("t0"), F.col("first").alias("v"))
    lists = materialize(repeated.groupBy("vid").agg(F.collect_set("key").alias("keys")).join(holders, F.col("vid") == F.col("t0")).select("v", "t0", "keys"), "lists")
    some, _ = among(plain, lists.select(F.col("v").alias("d")))
    stretches = materialize(met(pieces(some, lists)), "stretches")
    found = materialize(paths(stretches), "paths")
    involved = found.select("d").unionByName(found.select(F.col("src_d").alias("d"))).distinct()
    some, _ = among(plain, involved)
    length = F.col("stop") - F.col("start")
    own = found.select("d", "t", "start", "stop")
    theirs = found.select(F.col("src_d").alias("d"), F.col("src_t").alias("t"), F.col("src_start").alias("start"), (F.col("src_start") + length).alias("stop"))
    sums = materialize(checksums(some, own.unionByName(theirs)), "sums")
    right = sums.select(F.col("d").alias("src_d"), F.col("t").alias("src_t"), F.col("start").alias("src_start"), F.col("stop").alias("src_stop"), F.col("sum").alias("src_sum"))
    true = found.withColumn("src_stop", F.col("src_start") + length).join(sums, ["d", "t", "start", "stop"]).join(right, ["src_d", "src_t", "src_start", "src_stop"]).where("sum = src_sum")
    copied = classes.join(firsts.where("first < last"), ["t", "c", "o"]).where("d > first").select("d", "t", F.lit(-1).alias("start"), F.lit(-1).alias("stop")).distinct()
    cuts = materialize(true.select("d", "t", "start", "stop").unionByName(copied), "cuts")
    held = docs.sparkSession.sparkContext.broadcast(slots_filter(cuts.select("d"), "d"))
    slot = F.pmod(F.xxhash64("d"), F.lit(1 << FILTER_BITS)).cast("int")
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_words long, n_removed long, kept_sha256 string" + (", kept_text string" if with_text else "")
    names = ["doc_id", "n_words", "n_removed", "kept_sha256"] + ["kept_text"] * with_text

    def close(ids, words: Words, gone: np.ndarray):
        n = len(words.first) - 1
        kept = np.flatnonzero(~gone)
        lens = (words.end - words.start)[kept]
        heads = np.concatenate([[0], np.cumsum(lens + 1)])
        out = np.full(int(heads[-1]), 32, np.uint8)
        within_ = np.arange(int(lens.sum())) - np.repeat(np.cumsum(lens) - lens, lens)
        out[within_ + np.repeat(heads[:-1], lens)] = words.data[within_ + np.repeat(words.start[kept], lens)]
        cut = np.searchsorted(kept, words.first)
        parts = [out[heads[a] : max(heads[a], heads[b] - 1)].tobytes() for a, b in zip(cut[:-1], cut[1:])]
        removed = words.counts - np.diff(cut)
        cols = [ids, pa.array(words.counts), pa.array(removed), pa.array([hashlib.sha256(p).hexdigest() for p in parts], pa.string())]
        if with_text:
            cols.append(pa.array([p.decode() for p in parts], pa.string()))
        assert len(parts) == n
        return pa.RecordBatch.from_arrays(cols, names)

    def untouched(batches):
        for batch in batches:
            s = batch.column(2).to_numpy(zero_copy_only=False)
            clean = batch.filter(pa.array(~(held.value[s >> 3] >> (s & 7) & 1).astype(bool)))
            for part, texts in chunks(iter([clean])):
                words = split_words(texts, BLANK_WORDS)
                yield close(part.column(0), words, np.zeros(len(words.start), bool))

    def touched(batches):
        for batch, texts in chunks(batches):
            words = split_words(texts, BLANK_WORDS)
            hashes = hash_words(words)
            k1, ok = ngrams(hashes, SPAN, 1), within(words, SPAN)
            t, lists = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            starts = []
            for i, own in enumerate(lists):
                cuts = [c for c in own or () if c["t"] == t[i]]
                if any(c["start"] < 0 for c in cuts):  # a later copy of a whole text
                    starts.append(np.arange(words.first[i], max(words.first[i], words.first[i + 1] - SPAN + 1)))
                elif cuts:
                    lo, hi = int(words.first[i]), int(words.first[i + 1]) - SPAN + 1
                    seen = np.unique(np.concatenate([k1[lo + c["start"] : lo + c["stop"]] for c in cuts]))
                    mine = k1[lo:hi]
                    near = np.minimum(np.searchsorted(seen, mine), len(seen) - 1)
                    starts.append(lo + np.flatnonzero(seen[near] == mine))
            at = np.concatenate(starts) if starts else np.zeros(0, np.int64)
            assert not len(at) or ok[at].all()
            yield close(batch.column(0), words, cover(len(words.start), at, SPAN))

    some, _ = among(source, cuts.select("d"))
    lists = cuts.distinct().groupBy("d").agg(F.collect_list(F.struct("t", "start", "stop")).alias("cuts")).withColumnRenamed("d", "v")
    hit = some.join(lists, F.col("d") == F.col("v"), "left").select("doc_id", "text", "t", "cuts").mapInArrow(touched, schema)
    rest = source.select("doc_id", "text", slot.alias("s")).mapInArrow(untouched, schema)
    return rest.unionByName(hit)
