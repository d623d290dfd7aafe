"""A hidden Markov language model over whole texts, beside an add-one word model.

Tokens are blank-separated words with A-Z lowered, and one end mark for each text.  Word counts
cover all training texts; a word's probability is (c + 1) / (N + V + 1).

The Markov model sees word classes: every word with LEAST occurrences or more, the end mark, and
groups of the other words by their last byte and length, so that its emissions grow with the corpus.
Inside a group, words keep their share of the word model, so the likelihood of a text is that of
its classes times those shares.  Texts are turned into classes once and written down; all passes and
the scoring read those.

Baum-Welch starts with one stepwise pass: the training texts are dealt to FOLDS parts of equal chance,
and the expected counts of each part, blended into those of the parts before, give new weights at
once.  Full passes over all training texts follow until one gains less than the share SETTLED of the
likelihood's logarithm.  Expected counts are added up by class in a table, as the word counts are, and
what reaches the driver is a row for each class.  For training, long texts are cut into stretches,
with a start distribution of their own.  Scoring uses the scaled forward recursion over the whole
token sequence.

Words with LEAST occurrences or more are scored from a broadcast table (of MOST_WORDS words at
most: LEAST doubles until they fit); the others join the counts by their hash.

Defined results: null and empty texts hold the end mark alone; rows without an id are training rows;
an empty table gives no rows.  Words are told apart by 64-bit hashes.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.llm.store import materialize
from thetaweave.llm.textkernel import BLANK_WORDS, Texts, chunks, hash_words, released, signed, split_words

STATES = 8
SETTLED, LEAST_PASSES = 1e-3, 2
FOLDS, FADE = 16, 0.6  # parts of the stepwise pass, and how fast the weight of a part falls
PRIOR = 0.05  # added to the expected count of a class, on average
STRETCH = 64
LEAST, MOST_WORDS = 8, 2_000_000
LOT_TOKENS, TRAIN_TOKENS = 1_000_000, 100_000
END = -(2**62) + 1
GROUPS = 32 * 4


def surface(words) -> np.ndarray:
    """Group of each word by last byte and length."""
    last = words.data[words.end - 1].astype(np.int64)
    kind = np.where((last >= 97) & (last <= 122), last - 97, np.where((last >= 48) & (last <= 57), 26, np.where(last == 46, 27, np.where(last == 44, 28, np.where(last >= 128, 29, 30)))))
    size = np.searchsorted([3, 5, 9], words.end - words.start, side="right")
    return kind * 4 + size


def tokens(texts: Texts):
    """Hash and surface group of each word, and the words' ranges by text."""
    words = split_words(texts, BLANK_WORDS, lower=True)
    return signed(hash_words(words)), surface(words) if len(words.start) else np.zeros(0, np.int64), words.first


def norm(x: np.ndarray) -> np.ndarray:
    return x / x.sum(axis=-1, keepdims=True)


@dataclass
class Chain:
    """start and resume (of texts and of later stretches), step (states x states), emit (classes x states)."""

    start: np.ndarray
    resume: np.ndarray
    step: np.ndarray
    emit: np.ndarray

    @staticmethod
    def first(states: int, classes: int, seed: int = 5, share: np.ndarray | None = None) -> Chain:
        rng = np.random.default_rng(seed)
        start, resume, step = norm(rng.random(states) + 1), norm(rng.random(states) + 1), norm(rng.random((states, states)) + 4 * np.eye(states))
        return Chain(start, resume, step, np.ascontiguousarray(norm((rng.random((states, classes)) + 0.5) * (1 if share is None else share)).T))

    def seen(self, classes: np.ndarray) -> tuple[Chain, np.ndarray, np.ndarray]:
        """The chain of the classes that occur here, these classes, and the sequence in places among them."""
        place = np.zeros(len(self.emit), np.int32)
        place[classes] = 1
        own = np.flatnonzero(place)
        place[own] = np.arange(len(own), dtype=np.int32)
        return Chain(self.start, self.resume, self.step, self.emit[own]), own, place[classes]


@dataclass
class Counts:
    """Expected counts: emissions by class, steps, starts, resumptions; and the log10 likelihood they were taken at."""

    emit: np.ndarray
    step: np.ndarray
    start: np.ndarray
    resume: np.ndarray
    like: float

    def blend(self, other: Counts, weight: float) -> Counts:
        mixed = [(1 - weight) * a + weight * b for a, b in ((self.emit, other.emit), (self.step, other.step), (self.start, other.start), (self.resume, other.resume))]
        return Counts(*mixed, other.like)

    def chain(self, share: np.ndarray, scale: float = 1.0) -> Chain:
        """The weights that these counts, times scale, call for; share: of each class in the word model."""
        kinds = len(share)
        emit = norm((scale * self.emit + PRIOR * kinds * share[:, None]).T).T
        parts = norm(scale * self.start + 0.5), norm(scale * self.resume + 0.5), norm(scale * self.step + 0.1), np.ascontiguousarray(emit)
        return Chain(*(x.astype(np.float32) for x in parts))


def expected_counts(chain: Chain, classes: np.ndarray, first: np.ndarray) -> Counts:
    """Baum-Welch counts of token sequences classes[first[i]:first[i+1]], cut into stretches.

    All stretches step together, longest first; rows stand by time, so that one step is one range.
    The backward vectors are scaled by the forward ones, and so weigh the states without another sum.
    """
    kinds, states = chain.emit.shape
    kind = chain.emit.dtype
    lens = np.diff(first)
    cuts = -(-lens // STRETCH)
    owner = np.repeat(np.arange(len(lens)), cuts)
    if not len(owner):
        return Counts(np.zeros((kinds, states)), np.zeros((states, states)), np.zeros(states), np.zeros(states), 0.0)
    nth = np.arange(len(owner)) - np.repeat(np.cumsum(cuts) - cuts, cuts)
    begin = first[owner] + nth * STRETCH
    size = np.minimum(first[owner + 1] - begin, STRETCH)
    order = np.argsort(-size, kind="stable")
    begin, size, fresh = begin[order], size[order], (nth == 0)[order]
    alive = np.searchsorted(-size, -np.arange(int(size[0])), side="left")  # stretches longer than t
    heads = np.concatenate([[0], np.cumsum(alive)])
    places = classes[np.concatenate([begin[:n] + t for t, n in enumerate(alive)])]
    emit = chain.emit[places]
    ahead, scale = np.empty_like(emit), np.empty((len(emit), 1), kind)
    ones = np.ones((states, 1), kind)
    for t, n in enumerate(alive):
        now = slice(heads[t], heads[t + 1])
        if t == 0:
            ahead[now] = np.where(fresh[:n, None], chain.start, chain.resume)
        else:
            np.matmul(ahead[heads[t - 1] : heads[t - 1] + n], chain.step, out=ahead[now])
        ahead[now] *= emit[now]
        np.matmul(ahead[now], ones, out=scale[now])
        ahead[now] /= scale[now]
    emit /= scale
    back, turned = np.ones((alive[-1], states), kind), np.ascontiguousarray(chain.step.T)
    step = np.zeros((states, states))
    for t in range(len(alive) - 2, -1, -1):
        now, then = slice(heads[t], heads[t + 1]), slice(heads[t + 1], heads[t + 2])
        reach = emit[then]
        reach *= back
        ahead[then] *= back  # now the weight of each state there
        step += ahead[now][: len(reach)].T @ reach
        back = np.ones((alive[t], states), kind)
        np.matmul(reach, turned, out=back[: len(reach)])
    ahead[: alive[0]] *= back
    by_class = np.argsort(places, kind="stable")
    known = places[by_class]
    edges = np.flatnonzero(np.diff(known, prepend=-1))
    out = np.zeros((kinds, states))
    out[known[edges]] = np.add.reduceat(ahead[by_class], edges, axis=0, dtype=np.float64)
    begun = ahead[: alive[0]].astype(np.float64)
    return Counts(out, step * chain.step, begun[fresh].sum(axis=0), begun[~fresh].sum(axis=0), float(np.log10(scale.astype(np.float64)).sum()))


def forward(chain: Chain, classes: np.ndarray, first: np.ndarray) -> np.ndarray:
    """log10 likelihood of each whole sequence, by the scaled forward recursion."""
    lens = np.diff(first)
    order = np.argsort(-lens, kind="stable")
    begin, size = first[:-1][order], lens[order]
    total = np.zeros(len(lens))
    if not len(lens):
        return total
    emit, step, ones = chain.emit.astype(float), chain.step.astype(float), np.ones(chain.emit.shape[1])
    alive = len(lens) - np.searchsorted(size[::-1], np.arange(int(size[0])), side="right")
    a = np.tile(chain.start.astype(float), (len(lens), 1))
    for t, n in enumerate(alive.tolist()):
        a = a[:n] * emit[classes[begin[:n] + t]] if t == 0 else (a[:n] @ step) * emit[classes[begin[:n] + t]]
        s = a @ ones
        total[:n] += np.log10(s)
        a /= s[:, None]
    out = np.empty(len(lens))
    out[order] = total
    return out


@dataclass
class Words:
    """Frequent words by hash, ascending, each a class of its own, and the sizes of the word model."""

    hash: np.ndarray
    count: np.ndarray
    total: int
    kinds: int

    def log10(self, count):
        return np.log10((count + 1) / (self.total + self.kinds + 1))


def look(table: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Place of each h in the sorted table, or -1."""
    if not len(table):
        return np.full(len(h), -1)
    near = np.minimum(np.searchsorted(table, h), len(table) - 1)
    return np.where(table[near] == h, near, -1)


def class_of(at: np.ndarray, group: np.ndarray, known: int) -> np.ndarray:
    """at: place among the `known` frequent words, or -1.  The end mark's class is the last, known + GROUPS."""
    return np.where(at >= 0, at, known + group)


def with_ends(values: np.ndarray, first: np.ndarray, mark: int) -> tuple[np.ndarray, np.ndarray]:
    return np.insert(values, first[1:], mark), first + np.arange(len(first))


def held_out():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 == 2, F.lit(False))


def word_counts(docs: DataFrame) -> DataFrame:
    """(h, g, c): count of every training word; partitions add up their own words first."""

    def run(batches):
        held, rows = [], 0

        def merged():
            h, g, c = (np.concatenate(x) for x in zip(*held))
            u, at, inv = np.unique(h, return_index=True, return_inverse=True)
            return u, g[at], np.bincount(inv, weights=c).astype(np.int64)

        for _, texts in chunks(batches):
            h, g, first = tokens(texts)
            u, at, c = np.unique(np.append(h, np.full(texts.n, END)), return_index=True, return_counts=True)
            held.append((u, np.append(g, np.full(texts.n, GROUPS))[at], c))
            rows += len(u)
            if rows > 2_000_000:
                held = [merged()]
                rows = len(held[0][0])
                if rows > 1_000_000:
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in held[0]], ["h", "g", "c"])
                    held, rows = [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in merged()], ["h", "g", "c"])

    found = docs.where(~held_out()).select("text").mapInArrow(run, "h long, g long, c long")
    return found.groupBy("h").agg(F.min("g").alias("g"), F.sum("c").alias("c"))


def coded(docs: DataFrame, words: Words) -> DataFrame:
    """Of every text: doc_id, held_out, fold, n_tokens, known, base, rare words, and its classes as 32-bit numbers.

    Rare words count as unseen here; score() adds what those that were seen gain.
    """
    held = docs.sparkSession.sparkContext.broadcast(words)
    kind = docs.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "held_out", "fold", "n_tokens", "known", "base", "rare", "classes"]

    def run(batches):
        w = held.value
        logs, none = w.log10(w.count), float(w.log10(0))
        end = int(look(w.hash, np.array([END]))[0])
        for batch, texts in chunks(batches):
            h, g, first = tokens(texts)
            at = look(w.hash, h)
            c, ends = with_ends(class_of(at, g, len(w.hash)), first, len(w.hash) + GROUPS)
            at, _ = with_ends(at, first, end)
            h, _ = with_ends(h, first, END)
            found = at >= 0
            known = np.add.reduceat(found.astype(np.int64), ends[:-1])
            base = np.add.reduceat(np.where(found, logs[np.maximum(at, 0)] if len(logs) else none, none), ends[:-1])
            far = np.flatnonzero(~found)
            rare = pa.ListArray.from_arrays(pa.array(np.searchsorted(far, ends).astype(np.int32)), pa.array(h[far]))
            data = pa.py_buffer(np.ascontiguousarray(c.astype(np.int32)))
            classes = pa.Array.from_buffers(pa.binary(), texts.n, [None, pa.py_buffer((ends * 4).astype(np.int32)), data])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(3), pa.array(np.diff(ends)), pa.array(known), pa.array(base), rare, classes], names)

    fold = F.pmod(F.xxhash64("doc_id", F.octet_length("text"), F.lit(4)), F.lit(FOLDS)).cast("int").alias("fold")
    rows = docs.select("doc_id", "text", held_out().alias("held_out"), fold)
    return rows.mapInArrow(run, f"doc_id {kind}, held_out boolean, fold int, n_tokens long, known long, base double, rare array<long>, classes binary")


def lots(batches, column: int, most: int):
    """(batch, classes, first) of slices of the batches with about `most` tokens each, or one row."""
    for batch in batches:
        at = 0
        _, offs, data = batch.column(column).buffers()
        offs = np.frombuffer(offs, np.int32)[batch.column(column).offset :][: batch.num_rows + 1].astype(np.int64) if batch.num_rows else np.zeros(1, np.int64)
        data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
        while at < batch.num_rows:
            to = min(max(int(np.searchsorted(offs, offs[at] + 4 * most, side="right")) - 1, at + 1), batch.num_rows)
            yield batch.slice(at, to - at), data[offs[at] : offs[to]].view(np.int32), (offs[at : to + 1] - offs[at]) // 4
            at = to


def one_pass(rows: DataFrame, chain: Chain) -> Counts:
    """Expected counts of one pass over the classes of all rows."""
    held = rows.sparkSession.sparkContext.broadcast(chain)
    kinds, states = chain.emit.shape
    width = kinds + 2 + states  # a row for each class, for start, resume and each state's steps

    def run(batches):
        total, like = np.zeros((width, states)), 0.0
        for _, classes, first in lots(batches, 0, TRAIN_TOKENS):
            small, own, c = held.value.seen(classes)
            out = expected_counts(small, c, first)
            total[own] += out.emit
            total[kinds:] += np.concatenate([out.start[None], out.resume[None], out.step])
            like += out.like
        some = np.flatnonzero(total.any(axis=1))
        table = np.concatenate([total[some], np.full((1, states), like)])
        yield pa.RecordBatch.from_arrays([pa.array(np.append(some, width)), *[pa.array(table[:, k].astype(np.float32)) for k in range(states)]], ["i", *[f"x{k}" for k in range(states)]])

    names = [f"x{k}" for k in range(states)]
    # Every task hands on a row for each class that it met, so few tasks of many tokens each.
    few = rows.select("classes").coalesce(2 * rows.sparkSession.sparkContext.defaultParallelism)
    found = few.mapInArrow(released(run), "i long, " + ", ".join(f"{x} float" for x in names)).groupBy("i").agg(*[F.sum(x).alias(x) for x in names]).toArrow()
    held.destroy()
    rows.sparkSession.sparkContext._jvm.System.gc()  # else the shuffle files of all passes stay until the driver happens to collect its garbage
    table = np.zeros((width + 1, states))
    at = found["i"].to_numpy()
    for k, x in enumerate(names):
        table[at, k] = found[x].to_numpy()
    return Counts(table[:kinds], table[kinds + 2 : width], table[kinds], table[kinds + 1], float(table[width, 0]))


def baum_welch(rows: DataFrame, share: np.ndarray) -> tuple[Chain, list[float]]:
    """The chain, and the log10 likelihood before each full pass: one stepwise pass, then full ones until it settles."""
    chain, held = Chain.first(STATES, len(share), share=share), None
    for fold in range(FOLDS):
        counts = one_pass(rows.where(F.col("fold") == fold), chain)
        if counts.start.any():
            held = counts if held is None else held.blend(counts, (fold + 2) ** -FADE)
            chain = held.chain(share, FOLDS)
    likes: list[float] = []
    while True:
        counts = one_pass(rows, chain)
        likes.append(counts.like)
        chain = counts.chain(share)
        if len(likes) >= LEAST_PASSES and not likes[-1] - likes[-2] > SETTLED * abs(likes[-1]):
            return chain, likes


def vocabulary(counts: DataFrame) -> tuple[Words, np.ndarray]:
    """The words of the model and each class's share of the word model, from a table of word counts (h, g, c)."""
    total, kinds = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    least = LEAST
    while (frequent := counts.where(F.col("c") >= least).select("h", "c")).count() > MOST_WORDS:
        least *= 2
    frequent = frequent.toArrow()
    h, c = frequent["h"].to_numpy(), frequent["c"].to_numpy()
    order = np.argsort(h)
    h, c = h[order], c[order]
    n = len(h)
    share = np.append(c + 1.0, np.ones(GROUPS + 1))
    share[:n][h == END] = 1  # its class is the last
    group = F.when(F.col("h") == END, F.lit(GROUPS)).otherwise(F.col("g"))
    for r in counts.where((F.col("c") < least) | (F.col("h") == END)).groupBy(group.alias("k")).agg(F.sum(F.col("c") + 1).alias("m")).collect():
        share[n + r.k] += r.m
    return Words(h, c, int(total), int(kinds)), share / (total + kinds + 1)


def score(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row of docs."""
    spark = docs.sparkSession
    counts = materialize(word_counts(docs.select("doc_id", "text")), "counts")
    words, share = vocabulary(counts)
    rows = materialize(coded(docs.select("doc_id", "text"), words), "classes")
    chain, _ = baum_welch(rows.where(~F.col("held_out")), share / share.sum())
    held = spark.sparkContext.broadcast((chain, np.log10(share)))
    kind = docs.schema["doc_id"].dataType.simpleString()
    kept = ["doc_id", "held_out", "n_tokens", "known", "base", "rare"]

    def run(batches):
        chain, log_share = held.value
        for batch, classes, first in lots(batches, len(kept), LOT_TOKENS):
            small, own, c = chain.seen(classes)
            like = forward(small, c, first) - np.add.reduceat(log_share[own][c], first[:-1])
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(kept)], pa.array(like)], [*kept, "chain"])

    part = rows.select(*kept, "classes").mapInArrow(released(run), f"doc_id {kind}, held_out boolean, n_tokens long, known long, base double, rare array<long>, chain double")
    part = materialize(part.withColumn("row", F.monotonically_increasing_id()), "scored")
    # Rare words were counted as unseen above; those that were seen add the difference.
    gain = F.log10((F.col("c") + 1).cast("double"))
    seen = part.select("row", F.explode("rare").alias("h")).join(counts.select("h", "c"), "h").groupBy("row").agg(F.count("*").alias("more"), F.sum(gain).alias("gain"))
    done = part.drop("rare").join(seen, "row", "left")
    base = F.col("base") + F.coalesce("gain", F.lit(0.0))
    return done.select("doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("more", F.lit(0))).alias("n_known"), F.lit(words.total).cast("long").alias("train_tokens"), base.alias("base_score"), (base + F.col("chain")).alias("score"))
