"""Benchmark decontamination by winnowing.

Every run of GUARANTEE words holds, among its GUARANTEE - GRAM + 1 overlapping GRAM-word
hashes, a smallest one; that fingerprint is kept on both sides, so any shared run of that
length shares a fingerprint.  Document fingerprints are looked up among those of the
benchmark, and each hit is extended to the whole runs around it, compared word for word.

A benchmark of at most INDEX_BYTES of text is indexed and broadcast, and documents are scanned in
place, without a shuffle.  A larger one stays a table of its windows: one scan of the documents brings
the windows around fingerprints that a fixed-size bitmap of the benchmark's fingerprints lets pass, and
these join the benchmark's windows, word for word.  Both ways give the same rows.

Defined results: null or empty texts have no words and no hits; an item of fewer words than
GUARANTEE is one run of its own; an item without words, text or id is ignored; repeated items
count once; repeated documents are judged each for itself.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.llm.jaccard_join import FILTER_BITS, slot_bits
from thetaweave.llm.store import fresh, materialize
from thetaweave.llm.textkernel import ALNUM_WORDS, Texts, chunks, cover, hash_words, ngrams, runs, split_words, within

GRAM, GUARANTEE = 5, 10
INDEX_BYTES = 4 << 20
SLOTS = 1 << 20
PRINT_SLOTS = 1 << FILTER_BITS


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    out = x[: len(x) - w + 1].copy()
    for j in range(1, w):
        np.minimum(out, x[j : len(x) - w + 1 + j], out=out)
    return out


def winnow(words, hashes: np.ndarray, gram: int = GRAM, guarantee: int = GUARANTEE) -> tuple[np.ndarray, np.ndarray]:
    """Places and hashes of the kept fingerprints: all minima of windows of guarantee words."""
    w = guarantee - gram + 1
    grams = ngrams(hashes, gram)
    if len(grams) < w:
        return np.zeros(0, np.int64), grams[:0]
    low, valid = sliding_min(grams, w), within(words, guarantee)
    kept = np.zeros(len(grams), bool)
    for j in range(w):
        kept[j : j + len(low)] |= valid & (grams[j : j + len(low)] == low)
    at = np.flatnonzero(kept)
    return at, grams[at]


class Index:
    """Fingerprints and runs of one block of benchmark items."""

    def __init__(self, items: list[tuple[str, str]], gram: int = GRAM, guarantee: int = GUARANTEE):
        self.gram, self.guarantee = gram, guarantee
        self.items: dict[tuple[int, bytes], set[str]] = defaultdict(set)
        prints, whole, short = [], [], defaultdict(list)
        for item, text in items:
            raw = np.frombuffer(text.encode(), np.uint8)
            words = split_words(Texts(raw, np.array([0, len(raw)])), ALNUM_WORDS, lower=True)
            n = len(words.start)
            if not n:
                continue
            hashes, k = hash_words(words), min(n, guarantee)
            for i in range(n - k + 1):
                self.items[k, b" ".join(words.raw(j) for j in range(i, i + k))].add(item)
            if n < guarantee:
                short[n].append(ngrams(hashes, n))
            else:
                prints.append(winnow(words, hashes, gram, guarantee)[1])
                whole.append(ngrams(hashes, guarantee))
        one = lambda parts: np.unique(np.concatenate(parts)) if parts else np.zeros(0, np.uint64)
        self.prints, self.whole, self.short = one(prints), one(whole), {k: one(v) for k, v in sorted(short.items())}

    @staticmethod
    def among(values: np.ndarray, of: np.ndarray) -> np.ndarray:
        """Where values are in the sorted array; a bitmap on the low bits spares most searches."""
        if not len(of) or not len(values):
            return np.zeros(0, np.int64)
        slots = np.zeros(SLOTS, bool)
        slots[(of & np.uint64(SLOTS - 1)).astype(np.int64)] = True
        at = np.flatnonzero(slots[(values & np.uint64(SLOTS - 1)).astype(np.int64)])
        near = np.minimum(np.searchsorted(of, values[at]), len(of) - 1)
        return at[of[near] == values[at]]

    def scan(self, words, hashes: np.ndarray) -> list[tuple[int, int, set[str]]]:
        """(first word, number of words, items) of every run that some item holds."""
        tries = []
        places, prints = winnow(words, hashes, self.gram, self.guarantee)
        hits = places[self.among(prints, self.prints)]
        if len(hits):
            valid = within(words, self.guarantee)
            around = np.unique((hits[:, None] - np.arange(self.guarantee - self.gram + 1)).ravel())
            around = around[(around >= 0) & (around < len(valid))]
            around = around[valid[around]]
            long = ngrams(hashes, self.guarantee)
            tries += [(s, self.guarantee) for s in around[self.among(long[around], self.whole)].tolist()]
        for k, of in self.short.items():
            grams = ngrams(hashes, k)
            at = self.among(grams, of)
            tries += [(s, k) for s in at[within(words, k)[at]].tolist()]
        out = []
        for s, k in tries:
            if found := self.items.get((k, b" ".join(words.raw(j) for j in range(s, s + k)))):
                out.append((s, k, found))
        return out


def items_of(benchmark: DataFrame) -> DataFrame:
    return benchmark.select(F.col("item_id").cast("string").alias("item"), F.col("text")).where("item is not null and text is not null")


def bench_windows(items: DataFrame, gram: int = GRAM, guarantee: int = GUARANTEE) -> DataFrame:
    """(win, k, item, print): every window of each item as text, its words, and the slot of its fingerprint."""

    def run(batches):
        for batch, texts in chunks(batches):
            words = split_words(texts, ALNUM_WORDS, lower=True)
            hashes, item = hash_words(words), batch.column(0).to_pylist()
            low, whole = sliding_min(ngrams(hashes, gram), guarantee - gram + 1) if len(hashes) >= guarantee else hashes[:0], within(words, guarantee)
            rows = [(s, guarantee, int(low[s])) for s in np.flatnonzero(whole).tolist()]
            for d in np.flatnonzero((words.counts > 0) & (words.counts < guarantee)).tolist():
                lo, hi = int(words.first[d]), int(words.first[d + 1])
                rows.append((lo, hi - lo, int(ngrams(hashes[lo:hi], hi - lo)[0])))
            cols = [[b" ".join(words.raw(j) for j in range(s, s + k)).decode() for s, k, _ in rows], [k for _, k, _ in rows], [item[words.doc[s]] for s, _, _ in rows], [x & (PRINT_SLOTS - 1) for _, _, x in rows]]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.string(), pa.int32(), pa.string(), pa.int64()))], ["win", "k", "item", "print"])

    return items.select("item", "text").mapInArrow(run, "win string, k int, item string, print long").distinct()


def candidate_windows(numbered: DataFrame, text_col: str, row: str, prints: np.ndarray, lengths: list[int], gram: int = GRAM, guarantee: int = GUARANTEE) -> DataFrame:
    """(at, s, k, win): windows of the documents around fingerprints whose slot is set in the bitmap `prints`."""
    held = numbered.sparkSession.sparkContext.broadcast(prints)

    def run(batches):
        slots = np.unpackbits(held.value, bitorder="little").view(bool)
        passing = lambda x: slots[(x & np.uint64(PRINT_SLOTS - 1)).astype(np.int64)]
        for batch, texts in chunks(batches, text_col):
            words = split_words(texts, ALNUM_WORDS, lower=True)
            hashes, at = hash_words(words), batch.column(1).to_numpy()
            places, found = winnow(words, hashes, gram, guarantee)
            hits, valid = places[passing(found)], within(words, guarantee)
            around = np.unique((hits[:, None] - np.arange(guarantee - gram + 1)).ravel())
            around = around[(around >= 0) & (around < len(valid))]
            tries = [(s, guarantee) for s in around[valid[around]].tolist()]
            for k in lengths:
                grams = ngrams(hashes, k)
                if len(grams):
                    tries += [(s, k) for s in np.flatnonzero(within(words, k) & passing(grams)).tolist()]
            cols = [[int(at[words.doc[s]]) for s, _ in tries], [s - int(words.first[words.doc[s]]) for s, _ in tries], [k for _, k in tries], [b" ".join(words.raw(j) for j in range(s, s + k)).decode() for s, k in tries]]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.string()))], ["at", "s", "k", "win"])

    return numbered.select(text_col, row).mapInArrow(run, "at long, s long, k int, win string")


ADDED = {"n_words": "long", "n_hit": "long", "n_items": "long", "items_sha256": "string", "contaminated": "boolean", "items": "string"}


def added(keep: list[str]) -> dict[str, str]:
    """The names under which ADDED stand beside the columns `keep`: changed where they clash."""
    out: dict[str, str] = {}
    for name in ADDED:
        out[name] = fresh([*keep, *out.values()], name)
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, keep: list[str] | None = None, index_bytes: int = INDEX_BYTES) -> DataFrame:
    """The columns `keep` of every document (doc_id alone by default) and what it shares with the benchmark, named as by added(keep)."""
    keep = keep or ["doc_id"]
    spark = docs.sparkSession
    items = items_of(benchmark)
    extra = [] if "text" in keep else [F.col("text").alias(fresh(keep, "_text"))]
    frame = docs.select(*[F.col(f"`{c}`") for c in keep], *extra)
    text_col = frame.columns[-1] if extra else "text"
    n_kept = len(keep)
    kept_schema = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def found(batches, index):
        for batch, texts in chunks(batches, text_col):
            words = split_words(texts, ALNUM_WORDS, lower=True)
            by_doc = defaultdict(list)
            for s, k, items in index.scan(words, hash_words(words)):
                d = int(words.doc[s])
                by_doc[d].append((s - int(words.first[d]), k, items))
            yield batch, words.counts, by_doc

    def summary(n: int, hits: list) -> tuple:
        if not hits:
            return 0, 0, hashlib.sha256(b"").hexdigest(), False, ""
        mask = cover(n, np.array([h[0] for h in hits]), np.array([h[1] for h in hits]))
        items = sorted(set().union(*(h[2] for h in hits)))
        text = ",".join(items)
        return int(mask.sum()), len(items), hashlib.sha256(text.encode()).hexdigest(), bool(mask.any()), text

    def finish(counts, rows) -> list[pa.Array]:
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.bool_(), pa.string()]
        cols = list(zip(*rows)) or [[]] * 5
        return [pa.array(np.asarray(counts, np.int64)), *(pa.array(c, k) for c, k in zip(cols, kinds))]

    names = [*keep, *added(keep).values()]
    schema = f"{kept_schema}, " + ", ".join(f"`{n}` {ADDED[k]}" for k, n in added(keep).items())
    if (items.agg(F.sum(F.octet_length("text"))).first()[0] or 0) <= index_bytes:
        held = spark.sparkContext.broadcast(Index([(r.item, r.text) for r in items.collect()]))

        def one_pass(batches):
            for batch, counts, by_doc in found(batches, held.value):
                rows = [summary(int(n), by_doc.get(i, [])) for i, n in enumerate(counts)]
                yield pa.RecordBatch.from_arrays([*batch.columns[:n_kept], *finish(counts, rows)], names)

        return frame.mapInArrow(one_pass, schema)

    row, at, hits = (fresh(frame.columns, c) for c in ("_row", "_at", "_hits"))
    numbered = materialize(frame.withColumn(row, F.monotonically_increasing_id()), "decontaminate")
    windows = materialize(bench_windows(items), "windows")
    lengths = [r.k for r in windows.where(F.col("k") < GUARANTEE).select("k").distinct().collect()]
    tries = candidate_windows(numbered, text_col, row, slot_bits(windows, F.col("print")), lengths)
    met = tries.join(windows.select("win", F.col("k").alias("_k"), "item").distinct(), ["win"]).where("k = _k")
    per_place = met.groupBy("at", "s", "k").agg(F.collect_set("item").alias("ids"))
    per_doc = per_place.groupBy(F.col("at").alias(at)).agg(F.collect_list(F.struct("s", "k", "ids")).alias(hits))
    joined = numbered.join(per_doc, F.col(row) == F.col(at), "left").select(*[f"`{c}`" for c in frame.columns], hits)

    def close(batches):
        for batch, texts in chunks(batches, text_col):
            counts = split_words(texts, ALNUM_WORDS, lower=True).counts
            lists = batch.column(batch.num_columns - 1).to_pylist()
            rows = [summary(int(n), [(h["s"], h["k"], set(h["ids"])) for h in hs or []]) for n, hs in zip(counts, lists)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:n_kept], *finish(counts, rows)], names)

    return joined.mapInArrow(close, schema)
