"""Toxicity: a convolutional text classifier trained in numpy.

A word's vector is the sum of the hashed embeddings of the word and of its two byte prefixes
(so that inflected forms share evidence).  Filters of width 1, 2 and 3 slide over the words,
each keeps its largest response in the whole text, and a logistic layer reads those.  The
fitted score is recalibrated on all labelled rows that the fit did not see, and a rejecting
threshold is calibrated on them for every language: a language's own rows count beside the rows of
all languages, which stand for PRIOR_TOXIC toxic ones, so one with few labels stays near CUT, the
best cut over all.

Only the fit uses a bounded sample of labelled rows: SAMPLE of each label, without a quarter that is
set aside, whole texts in a random order up to SAMPLE_BYTES.  It runs in one task on an executor; ids and
weights reach the driver, no texts.  The model holds the MOST_FEATURES features that tell the labels
apart best, a parameter of its size; weaker ones count as unknown words.  Calibration scores the other
labelled rows in place and reads one count for each language, label and bin of the score.  Scoring runs
over every whole text in place.  Labels, language, source and id are no inputs of a score; the language
only picks the threshold of `flagged`.

Defined results: null and empty texts get the score of a text without known words; a label
table without both labels gives the share of label 1 as every score; null labels are ignored, and
a document labelled twice counts with the larger label; repeated rows are samples of their own.
"""

from __future__ import annotations

import io
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.llm.store import fresh
from thetaweave.llm.textkernel import ALNUM_WORDS, Texts, Words, chunks, hash_words, released, split_words

SAMPLE = {1: 1200, 0: 3600}  # rows of each label at most
SAMPLE_BYTES = 32 << 20  # of their texts at most
CUT = 0.7
PRIOR_TOXIC = 20  # toxic rows that all languages together stand for in the threshold of each
BINS = 128  # bins of the calibration in one unit of the raw score's log odds
PREFIXES = (4, 6)
WIDTHS = (1, 2, 3)
DIM, FILTERS, EPOCHS, BATCH = 8, 6, 14, 32
MOST_FEATURES = 12_000
SLOT_BITS = 20


def feature_hashes(words: Words) -> np.ndarray:
    """A row for each word: hashes of the word and of its prefixes, kept apart by their seeds."""
    out = [hash_words(words, seed=11)]
    for i, n in enumerate(PREFIXES):
        cut = Words(words.data, words.start, np.minimum(words.end, words.start + n), words.doc, words.first)
        out.append(hash_words(cut, seed=12 + i))
    return np.stack(out, axis=1) if len(words.start) else np.zeros((0, 1 + len(PREFIXES)), np.uint64)


@dataclass
class Vocabulary:
    """Hash table from feature hashes to rows of the embedding; row 0 is for all others."""

    hashes: np.ndarray
    first: np.ndarray = field(init=False)
    second: np.ndarray = field(init=False)

    def __post_init__(self):
        self.first = np.zeros(1 << SLOT_BITS, np.int32)
        self.second = np.zeros(1 << SLOT_BITS, np.int32)
        rows = np.arange(1, len(self.hashes), dtype=np.int32)[::-1]  # the most telling feature wins a slot
        for table, slots in ((self.first, self.low(self.hashes)), (self.second, self.high(self.hashes))):
            table[slots[rows]] = rows

    def __reduce__(self):
        return Vocabulary, (self.hashes,)

    @staticmethod
    def low(h):
        return (h & np.uint64((1 << SLOT_BITS) - 1)).astype(np.int64)

    @staticmethod
    def high(h):
        return (h >> np.uint64(64 - SLOT_BITS)).astype(np.int64)

    def rows(self, h: np.ndarray) -> np.ndarray:
        a = self.first[self.low(h)]
        a = np.where(self.hashes[a] == h, a, 0)
        b = self.second[self.high(h)]
        return np.where(self.hashes[b] == h, b, a)


@dataclass
class Model:
    vocabulary: Vocabulary
    embed: np.ndarray
    filters: list[np.ndarray]
    bias: np.ndarray
    out: np.ndarray
    out_bias: float
    scale: tuple[float, float] = (1.0, 0.0)
    thresholds: dict[str, float] = field(default_factory=dict)

    def packed(self) -> bytes:
        """The weights as one value of a column; thresholds and scale come later."""
        out = io.BytesIO()
        np.savez(out, hashes=self.vocabulary.hashes, embed=self.embed, bias=self.bias, out=self.out, out_bias=self.out_bias, **{f"w{i}": w for i, w in enumerate(self.filters)})
        return out.getvalue()

    @staticmethod
    def unpacked(data: bytes) -> Model:
        x = np.load(io.BytesIO(data))
        return Model(Vocabulary(x["hashes"]), x["embed"], [x[f"w{i}"] for i in range(len(WIDTHS))], x["bias"], x["out"], float(x["out_bias"]))

    def responses(self, rows: np.ndarray, doc: np.ndarray, n: int):
        """Largest response of each filter in each text, over places with some known word."""
        high = np.tile(self.bias.astype(np.float32), (n, 1))
        known = np.flatnonzero(rows.any(axis=1))
        if not len(known):
            return high
        wide = max(WIDTHS)
        at = np.unique(np.concatenate([known - j for j in range(wide)]))
        at = at[at >= 0]
        vectors = []
        for j in range(wide):
            to = np.minimum(at + j, len(rows) - 1)
            same = (at + j < len(rows)) & (doc[to] == doc[at])
            vectors.append(self.embed[rows[to]].sum(axis=1) * same[:, None])
        z = np.concatenate([sum(vectors[j] @ w[j] for j in range(len(w))) for w in self.filters], axis=1) + self.bias
        heads = np.flatnonzero(np.diff(doc[at], prepend=-1))
        best = np.maximum.reduceat(z, heads, axis=0)
        owners = doc[at][heads]
        high[owners] = np.maximum(high[owners], best)
        return high

    def logits(self, texts: Texts) -> np.ndarray:
        """Raw log odds, before the scale."""
        words = split_words(texts, ALNUM_WORDS, lower=True)
        h = feature_hashes(words)
        rows = np.stack([self.vocabulary.rows(h[:, c]) for c in range(h.shape[1])], axis=1) if len(h) else np.zeros((0, 3), np.int32)
        return np.maximum(self.responses(rows, words.doc, texts.n), 0) @ self.out + self.out_bias

    def scaled(self, logit: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(logit * self.scale[0] + self.scale[1], -40, 40)))

    def score(self, texts: Texts) -> np.ndarray:
        return self.scaled(self.logits(texts))


def pick_features(h: np.ndarray, doc: np.ndarray, toxic: np.ndarray) -> tuple[Vocabulary, np.ndarray]:
    """Features that tell the labels apart, most telling first, and their shrunk log odds."""
    n1, n0 = max(1, int(toxic.sum())), max(1, int((~toxic).sum()))
    found, odds, weight = [], [], []
    for c in range(h.shape[1]):
        order = np.lexsort((doc, h[:, c]))
        a, d = h[order, c], doc[order]
        new = np.ones(len(a), bool)
        new[1:] = (a[1:] != a[:-1]) | (d[1:] != d[:-1])
        a, d = a[new], d[new]
        values, inverse = np.unique(a, return_inverse=True)
        df1 = np.bincount(inverse, weights=toxic[d], minlength=len(values))
        df0 = np.bincount(inverse, minlength=len(values)) - df1
        p1, p0 = (df1 + 0.5) / (n1 + 1), (df0 + 0.5) / (n0 + 1)
        spread = np.sqrt(1 / (df1 + 0.5) + 1 / (df0 + 0.5))
        z = np.log(p1 / p0) / spread
        keep = (df1 + df0 >= 3) & (np.abs(z) >= 2.0)
        found.append(values[keep])
        odds.append(np.log(p1 / p0)[keep])
        weight.append(np.abs(z)[keep])
    found, odds, weight = map(np.concatenate, (found, odds, weight))
    best = np.argsort(-weight, kind="stable")[:MOST_FEATURES]
    return Vocabulary(np.concatenate([[np.uint64(0)], found[best]])), np.concatenate([[0.0], odds[best]])


class Adam:
    def __init__(self, shape, rate):
        self.m, self.v, self.t, self.rate = np.zeros(shape, np.float32), np.zeros(shape, np.float32), 0, rate

    def step(self, g):
        self.t += 1
        self.m += 0.1 * (g - self.m)
        self.v += 0.001 * (g * g - self.v)
        return self.rate * (self.m / (1 - 0.9**self.t)) / (np.sqrt(self.v / (1 - 0.999**self.t)) + 1e-8)


def fit_network(h: np.ndarray, counts: np.ndarray, toxic: np.ndarray, seed: int = 3) -> Model:
    """From the feature hashes of the words of some texts, end to end, and the number of words of each."""
    rng = np.random.default_rng(seed)
    vocabulary, odds = pick_features(h, np.repeat(np.arange(len(counts), dtype=np.int32), counts), toxic)
    rows = np.stack([vocabulary.rows(h[:, c]) for c in range(h.shape[1])], axis=1) if len(h) else np.zeros((0, 3), np.int32)
    first = np.concatenate([[0], np.cumsum(counts)])
    del h
    embed = rng.normal(0, 0.05, (len(odds), DIM)).astype(np.float32)
    embed[:, 0] = np.clip(odds, -3, 3) / 3  # the fit starts from what each feature tells alone
    embed[0] = 0
    filters = [rng.normal(0, 0.15, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
    for w in filters:
        w[:, 0, : FILTERS // 2] = 0.7
    total = FILTERS * len(WIDTHS)
    model = Model(vocabulary, embed, filters, np.full(total, -0.2, np.float32), rng.normal(0.3, 0.1, total).astype(np.float32), -1.0)
    slots = [(k, f) for k in range(len(WIDTHS)) for f in range(FILTERS)]
    adams = {"e": Adam(embed.shape, 0.01), "b": Adam(total, 0.01), "o": Adam(total, 0.02), "c": Adam(1, 0.02)} | {k: Adam(w.shape, 0.01) for k, w in enumerate(filters)}
    wide = max(WIDTHS)
    for _ in range(EPOCHS):
        for part in np.array_split(rng.permutation(len(counts)), max(1, len(counts) // BATCH)):
            ge, gw = np.zeros_like(embed), [np.zeros_like(w) for w in filters]
            gb, go, gc = np.zeros(total, np.float32), np.zeros(total, np.float32), 0.0
            for d in part:
                own = rows[first[d] : first[d + 1]]
                own = np.concatenate([own, np.zeros((wide, own.shape[1]), own.dtype)])
                x = embed[own].sum(axis=1)
                last = len(own) - wide + 1
                z = np.concatenate([sum(x[j : last + j] @ w[j] for j in range(len(w))) for w in filters], axis=1) + model.bias
                top = z.argmax(axis=0)
                high = z[top, np.arange(total)]
                act = np.maximum(high, 0)
                p = 1 / (1 + np.exp(-np.clip(act @ model.out + model.out_bias, -30, 30)))
                err = (p - toxic[d]) / len(part)
                go += err * act
                gc += err
                back = err * model.out * (high > 0)
                gb += back
                for s, (k, f) in enumerate(slots):
                    if back[s]:
                        for j in range(WIDTHS[k]):
                            gw[k][j, :, f] += back[s] * x[top[s] + j]
                            np.add.at(ge, own[top[s] + j], back[s] * filters[k][j, :, f])
            ge[0] = 0
            embed -= adams["e"].step(ge + 1e-5 * embed)
            embed[0] = 0
            for k, w in enumerate(filters):
                w -= adams[k].step(gw[k] + 1e-4 * w)
            model.bias -= adams["b"].step(gb)
            model.out -= adams["o"].step(go + 1e-4 * model.out)
            model.out_bias -= float(adams["c"].step(np.array([gc], np.float32))[0])
    return model


def binned(logit: np.ndarray) -> np.ndarray:
    return np.rint(np.clip(logit, -20, 20) * BINS).astype(np.int64)


def calibrate(model: Model, x: np.ndarray, toxic: np.ndarray, langs: list[str], weight: np.ndarray) -> None:
    """x: raw log odds of a group of labelled rows; weight: how many labelled rows it stands for.  Logistic scale of the raw score with its best cut at CUT, and for each language the threshold with the best F1."""
    a, b = 1.0, 0.0
    n1, n0 = weight[toxic].sum(), weight[~toxic].sum()
    goal = np.where(toxic, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    prior = 1.0

    def loss(a, b):
        t = np.clip(a * x + b, -30, 30)
        return (weight * (np.logaddexp(0, t) - goal * t)).sum() + prior * ((a - 1) ** 2 + 0.1 * b * b)

    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(a * x + b, -30, 30)))
        w = weight * (p * (1 - p) + 1e-6)
        g = np.array([(weight * (p - goal) * x).sum() + 2 * prior * (a - 1), (weight * (p - goal)).sum() + 0.2 * prior * b])
        h = np.array([[(w * x * x).sum() + 2 * prior, (w * x).sum()], [(w * x).sum(), w.sum() + 0.2 * prior]])
        step = np.linalg.solve(h, g)
        while np.abs(step).max() > 1e-6 and loss(max(a - step[0], 0.05), b - step[1]) > loss(a, b):
            step /= 2
        a, b = max(a - step[0], 0.05), b - step[1]
    # The cut with the best F1 on these rows is moved to CUT; the slope stays.
    tries = np.unique(x)
    tries = np.concatenate([[tries[0] - 1], (tries[1:] + tries[:-1]) / 2])
    f1 = np.array([2 * weight[toxic & (x >= t)].sum() / (n1 + weight[x >= t].sum() + 1e-9) for t in tries[:: max(1, len(tries) // 2000)]])
    best = tries[:: max(1, len(tries) // 2000)][f1 >= f1.max() - 1e-9]
    if n1 >= 5:
        b = float(np.log(CUT / (1 - CUT)) - a * np.median(best))
    model.scale = (float(a), float(b))
    score = model.scaled(x)
    tries = np.round(np.arange(0.3, 0.951, 0.05), 2)
    prior = weight * min(1.0, PRIOR_TOXIC / max(n1, 1e-9))
    for lang in sorted({x for x in langs if x is not None}):
        u = prior + weight * np.array([x == lang for x in langs])
        f1 = [2 * u[toxic & (score >= t)].sum() / max(1e-9, u[toxic].sum() + u[score >= t].sum()) for t in tries]
        best = np.flatnonzero(np.array(f1) >= max(f1) - 1e-9)
        model.thresholds[lang] = float(tries[best[len(best) // 2]])


def may_learn():
    return F.crc32(F.col("doc_id").cast("string")) % 3 != 1


def counted(frame: DataFrame, one: DataFrame, fitted: DataFrame, model: Model) -> DataFrame:
    """lang, toxic, bin, n: all rows of frame that one(doc_id, toxic) labels and the fit did not use, by bin of their raw log odds.

    Texts are scored where they lie; only ids and bins meet the labels.
    """
    held = frame.sparkSession.sparkContext.broadcast(model)
    kind = frame.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for batch, texts in chunks(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(binned(held.value.logits(texts)))], ["doc_id", "lang", "bin"])

    open_rows = frame.where("doc_id is not null").where(may_learn()).select("doc_id", "text", "lang").mapInArrow(run, f"doc_id {kind}, lang string, bin long")
    return open_rows.join(F.broadcast(fitted), "doc_id", "left_anti").join(one, "doc_id").groupBy("lang", "toxic", "bin").agg(F.count("*").alias("n"))


def constant(share: float) -> Model:
    """Without both labels: one score for all."""
    share = min(max(share, 0.01), 0.99)
    wide = len(WIDTHS)
    return Model(Vocabulary(np.zeros(1, np.uint64)), np.zeros((1, DIM), np.float32), [np.zeros((w, DIM, 1), np.float32) for w in WIDTHS], np.zeros(wide, np.float32), np.zeros(wide, np.float32), float(np.log(share / (1 - share))))


def fit_sample(sample: DataFrame, most_bytes: int) -> DataFrame:
    """One row: the fitted model, the ids it was fitted on, and their languages, labels and bins.

    sample: doc_id, text, lang, toxic, aside, turn.  Rows come in order of turn; as they are read, only
    the hashes of their words are kept, and none beyond most_bytes of text.
    """
    kind = sample.schema["doc_id"].dataType.simpleString()
    schema = f"model binary, ids array<{kind}>, langs array<string>, toxic array<boolean>, bins array<long>"

    def run(batches):
        hashes, counts, rows, size = [], [], [], 0
        for batch, texts in chunks(batches):
            words = split_words(texts, ALNUM_WORDS, lower=True)
            h = feature_hashes(words)
            ends = size + texts.offs[1:]
            n = max(int(np.searchsorted(ends, most_bytes, side="right")), 0 if rows else 1)
            hashes.append(h[: words.first[n]])
            counts.append(words.counts[:n])
            rows += batch.slice(0, n).drop_columns(["text"]).to_pylist()
            size = int(ends[-1])
            if size > most_bytes:
                break
        if not rows:
            return
        h, counts = np.concatenate(hashes), np.concatenate(counts)
        toxic, aside = np.array([r["toxic"] == 1 for r in rows]), np.array([r["aside"] for r in rows])
        use = ~aside if toxic[~aside].any() and not toxic[~aside].all() else np.ones(len(rows), bool)
        own = np.flatnonzero(use)
        if not toxic[own].any() or toxic[own].all():
            model, bins = constant(float(toxic.mean())), np.zeros(len(own), np.int64)
        else:
            h, counts = h[np.repeat(use, counts)], counts[use]
            model = fit_network(h, counts, toxic[own])
            known = np.stack([model.vocabulary.rows(h[:, c]) for c in range(h.shape[1])], axis=1) if len(h) else np.zeros((0, 3), np.int32)
            bins = binned(np.maximum(model.responses(known, np.repeat(np.arange(len(own)), counts), len(own)), 0) @ model.out + model.out_bias)
        done = [[model.packed()], [[rows[i]["doc_id"] for i in own]], [[rows[i]["lang"] for i in own]], [toxic[own].tolist()], [bins.tolist()]]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(done, (pa.binary(), pa.list_(batch.schema.field("doc_id").type), pa.list_(pa.string()), pa.list_(pa.bool_()), pa.list_(pa.int64())))], ["model", "ids", "langs", "toxic", "bins"])

    return sample.repartition(1).sortWithinPartitions("turn", "doc_id").mapInArrow(released(run), schema)


def train(docs: DataFrame, labels: DataFrame, sample: dict[int, int] | None = None, sample_bytes: int = SAMPLE_BYTES) -> Model:
    """Fit on at most sample[label] rows of each label, picked by a hash of the id among those that learning may use; calibrated on all others of these."""
    usable = labels.where("doc_id is not null and toxic is not null").where(may_learn())
    one = usable.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    mixed = F.xxhash64("doc_id", F.lit(5))
    sample = sample or SAMPLE
    ids = one.where("toxic = 1").orderBy(mixed).limit(sample[1]).unionByName(one.where("toxic = 0").orderBy(mixed).limit(sample[0]))
    frame = docs.select("doc_id", "text", *([F.col("lang").cast("string").alias("lang")] if "lang" in docs.columns else [F.lit(None).cast("string").alias("lang")]))
    aside = F.pmod(F.xxhash64("doc_id", F.lit(6)), F.lit(4)) == 0
    picked = frame.join(F.broadcast(ids), "doc_id").select("doc_id", "text", "lang", "toxic", aside.alias("aside"), F.xxhash64("doc_id", F.lit(7)).alias("turn"))
    got = fit_sample(picked, sample_bytes).first()
    if got is None:
        return constant(0.0)
    model = Model.unpacked(bytes(got.model))
    if len(model.embed) == 1:
        return model
    fitted = docs.sparkSession.createDataFrame([(i,) for i in sorted(set(got.ids))], frame.select("doc_id").schema)
    rest = counted(frame, one, fitted, model).toArrow().sort_by([("lang", "ascending"), ("toxic", "ascending"), ("bin", "ascending")])
    if not rest.num_rows:  # all that is labelled was fitted
        calibrate(model, np.array(got.bins) / BINS, np.array(got.toxic), got.langs, np.ones(len(got.bins)))
        return model
    bad, n = np.array(rest["toxic"].to_pylist(), bool), rest["n"].to_numpy().astype(float)
    # The rows of a label that were fitted are stood for by its other rows.
    toxic = np.array(got.toxic)
    full = {y: 1 + (toxic == y).sum() / max(1.0, n[bad == y].sum()) for y in (True, False)}
    calibrate(model, rest["bin"].to_numpy() / BINS, bad, rest["lang"].to_pylist(), n * np.where(bad, full[True], full[False]))
    return model


def scored(docs: DataFrame, model: Model, score_col: str = "score") -> DataFrame:
    """All columns of docs and the score of its text."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    name = fresh(docs.columns, score_col)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema) + f", `{name}` double"

    def run(batches):
        for batch, texts in chunks(batches):
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(held.value.score(texts).astype(np.float64))], [*batch.schema.names, name])

    return docs.mapInArrow(run, schema)


def flag(lang: str, score: str, model: Model):
    """True where the score reaches its language's threshold; CUT holds for languages without one."""
    limit = F.lit(CUT)
    for k, t in sorted(model.thresholds.items()):
        limit = F.when(F.col(lang) == k, F.lit(t)).otherwise(limit)
    return F.col(score) >= limit
