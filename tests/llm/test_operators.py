"""Operators against brute force on a small table of hard cases, and on degenerate tables."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from tests.conftest import duck, rows
from thetaweave.llm import debruijn_dedup, decontaminate, hmm_lm, jaccard_join, media, mixing, pii, sharding, suffix_dedup, toxicity
from thetaweave.llm.queries import ORACLES, QUERIES

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
AZ = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
blank = lambda s: re.findall(r"[^\x20\x09-\x0D]+", s or "")
alnum = lambda s: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (s or "").translate(AZ))


def hard_cases():
    rnd = random.Random(11)
    word = lambda: "".join(rnd.choice(["ka", "to", "mé", "li", "ßu", "X", "re", "on"]) for _ in range(rnd.randint(1, 4)))
    text = lambda n: " ".join(word() for _ in range(n))
    base, passage = text(120), text(80)
    out = [None, "", "   \t\n ", "one", "One  two\tthree", base, base, base.replace(" ", "\n", 3), passage, text(3000) + " " + passage, "na " * 900]
    for i in range(8):  # near copies of one text, and passages in different surroundings
        w = base.split()
        for _ in range(i):
            w[rnd.randrange(len(w))] = word()
        out.append(" ".join(w))
        out.append(f"{text(20 + i)} {passage} {text(15)}")
    out += [text(rnd.randint(1, 60)) for _ in range(25)] + [base.upper(), "👍 " + passage[:300] + " é", "a" * 5000, passage + passage]
    rows_ = [(i, t, rnd.choice(["en", "de", None]), rnd.choice(["s1", "s2", None]), len(t or "")) for i, t in enumerate(out)]
    rnd.shuffle(rows_)
    return rows_ + [rows_[3], rows_[5]]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(hard_cases(), SCHEMA)


@pytest.fixture(scope="module")
def clashing(docs):
    """The same with columns that bear the operators' inner names."""
    names = ["t", "d", "key", "vid", "n", "score", "_row", "_tie", "_part", "slot", "hits", "size", "one", "shard", "_text", "text2", "at", "_at", "_hits", "N_Words", "n_hit", "n_items", "items_sha256", "contaminated", "items", "component_id", "target", "nth", "before", "n_copies", "held_out", "classes", "base", "found", "more", "x", "email", "aside", "toxic", "turn", "model", "bin", "v", "rows", "law", "text_crc32"]
    out = docs
    for c in names:
        out = out.withColumn(c, F.lit(f"{c}!"))
    return out


BENCH = [(1, None), (2, ""), (3, "One two THREE"), (4, "one")]


def bench_rows():
    passage = next(r[1] for r in hard_cases() if r[0] == 8)
    w = passage.split()
    return BENCH + [(5, " ".join(w[10:40])), (5, " ".join(w[10:40])), (6, " ".join(w[50:59])), (7, "absent words here " * 5), (None, w[0])]


def expected_hits(text, items):
    w = alnum(text)
    hit, ids = set(), set()
    for item, t in items:
        x = alnum(t)
        if item is None or not x:
            continue
        k = min(10, len(x))
        runs = {tuple(x[i : i + k]) for i in range(len(x) - k + 1)}
        for i in range(len(w) - k + 1):
            if tuple(w[i : i + k]) in runs:
                hit |= set(range(i, i + k))
                ids.add(str(item))
    return len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), bool(hit)


@pytest.mark.parametrize("block", [1 << 24, 200])
def test_decontamination(spark, clashing, block):
    bench = spark.createDataFrame(bench_rows(), "item_id long, text string")
    out = decontaminate.contamination(clashing, bench, index_bytes=block).collect()
    want = sorted((r[0], *expected_hits(r[1], bench_rows())) for r in hard_cases())
    every = decontaminate.contamination(clashing, bench, keep=clashing.columns, index_bytes=block)
    name = decontaminate.added(clashing.columns)["contaminated"]
    assert every.columns[: len(clashing.columns)] == clashing.columns and name not in clashing.columns
    assert sorted((r["doc_id"], r[name]) for r in every.select("doc_id", name).collect()) == sorted((w[0], w[5]) for w in want)
    assert sorted((r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in out) == want


def shingle_set(text):
    w = blank((text or "").translate(AZ))
    return {tuple(w)} if 0 < len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def expected_components(data):
    sets = [(d, shingle_set(t)) for d, t in data]
    parent = list(range(len(sets)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(sets)):
        for j in range(i):
            a, b = sets[i][1], sets[j][1]
            if a and b and 100 * len(a & b) >= 80 * len(a | b):
                parent[find(i)] = find(j)
    least = defaultdict(list)
    for i, (d, s) in enumerate(sets):
        least[find(i)].append(d)
    return sorted((d, len(s), min(least[find(i)])) for i, (d, s) in enumerate(sets))


@pytest.mark.parametrize("hot", [64, 2])
def test_similarity_join(clashing, hot, monkeypatch):
    monkeypatch.setattr(jaccard_join, "HOT", hot)
    out = jaccard_join.join(clashing).collect()
    assert sorted(tuple(r) for r in out) == expected_components([(r[0], r[1]) for r in hard_cases()])


def test_join_of_many_near_copies_in_tiles(spark, monkeypatch):
    rnd = random.Random(3)
    base = [f"w{i}" for i in range(200)]
    data = []
    for i in range(150):
        w = list(base)
        for _ in range(rnd.randint(0, 9)):
            w[rnd.randrange(200)] = f"x{rnd.randrange(10**6)}"
        data.append((i, " ".join(w[: 200 - rnd.randint(0, 30)])))
    monkeypatch.setattr(jaccard_join, "TILE", 32)
    out = jaccard_join.join(spark.createDataFrame(data, "doc_id long, text string")).collect()
    assert sorted(tuple(r) for r in out) == expected_components(data)


def test_one_document_of_each_group_stays(clashing):
    comps = expected_components([(r[0], r[1]) for r in hard_cases()])
    kept = jaccard_join.one_of_each(clashing)
    assert kept.columns == clashing.columns
    assert sorted(r.doc_id for r in kept.collect()) == sorted({c[2] for c in comps})


def test_another_text_under_an_id_that_goes_stays(spark):
    near, other = " ".join(f"w{i}" for i in range(60)), " ".join(f"x{i}" for i in range(60))
    kept = jaccard_join.one_of_each(spark.createDataFrame([(3, near), (7, near + " y"), (7, other), (8, None)], "doc_id long, text string"))
    assert sorted(map(tuple, kept.collect())) == [(3, near), (7, other), (8, None)]


def expected_bytes(data):
    raw = [(d, (t or "").encode()) for d, t in data]
    seen = Counter(r[i : i + 400] for _, r in raw for i in range(len(r) - 399))
    out = []
    for d, r in raw:
        gone = bytearray(len(r))
        for i in range(len(r) - 399):
            if seen[r[i : i + 400]] > 1:
                gone[i : i + 400] = b"\1" * 400
        kept = bytes(b for b, g in zip(r, gone) if not g)
        out.append((d, len(r), len(r) - len(kept), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(kept).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize("crowd,segment", [(2000, 1 << 20), (2, 1 << 20), (2000, 700)])
def test_byte_repeats(docs, clashing, crowd, segment, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "CROWD", crowd)
    monkeypatch.setattr(suffix_dedup, "SEGMENT", segment)
    out = suffix_dedup.deduplicate(clashing if crowd > 2 else docs).collect()
    assert sorted(tuple(r) for r in out) == expected_bytes([(r[0], r[1]) for r in hard_cases()])


def expected_words(data):
    first = {}
    for d, t in data:
        w = blank(t)
        for i in range(len(w) - 12):
            k = tuple(w[i : i + 13])
            first[k] = min(first.get(k, d), d)
    out = []
    for d, t in data:
        w = blank(t)
        gone = {i + j for i in range(len(w) - 12) if first[tuple(w[i : i + 13])] < d for j in range(13)}
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out.append((d, len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out)


def test_word_repeats(clashing):
    out = debruijn_dedup.deduplicate(clashing).collect()
    assert sorted(tuple(r) for r in out) == expected_words([(r[0], r[1]) for r in hard_cases()])


def test_language_model_base_and_likelihood(docs):
    import math

    import numpy as np

    out = {r.doc_id: r for r in hmm_lm.score(docs).collect()}
    data = {r[0]: r[1] for r in hard_cases()}
    train = [r for r in hard_cases() if zlib.crc32(str(r[0]).encode()) % 7 != 2]
    toks = lambda t: [*blank((t or "").translate(AZ)), 0]
    c = Counter(x for r in train for x in toks(r[1]))
    n, v = sum(c.values()), len(c)
    for d, r in out.items():
        w = toks(data[d])
        base = sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w)
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(w), sum(c[x] > 0 for x in w), n)
        assert abs(r.base_score - base) < 1e-6 * max(1, abs(base)) and r.score < 0
        assert r.held_out == (zlib.crc32(str(d).encode()) % 7 == 2)
    # The scaled recursion equals the sum over all state paths, and Baum-Welch counts add up.
    chain = hmm_lm.Chain.first(3, 5, 1)
    seq = np.array([0, 4, 2, 2, 1, 3])
    import itertools

    total = sum(chain.start[p[0]] * np.prod([chain.step[a, b] for a, b in zip(p, p[1:])]) * np.prod([chain.emit[o, s] for s, o in zip(p, seq)]) for p in itertools.product(range(3), repeat=6))
    assert abs(hmm_lm.forward(chain, seq, np.array([0, 6]))[0] - math.log10(total)) < 1e-9
    counts = hmm_lm.expected_counts(chain, np.tile(seq, 40), np.array([0, 6, 100, 240]))
    assert abs((counts.start + counts.resume).sum() - (1 + 2 + 3)) < 1e-6 and abs(counts.emit.sum() - 240) < 1e-6
    # The expected counts of one short sequence, by all state paths.
    paths = list(itertools.product(range(3), repeat=6))
    weight = np.array([chain.start[p[0]] * np.prod([chain.step[a, b] for a, b in zip(p, p[1:])]) * np.prod([chain.emit[o, s] for s, o in zip(p, seq)]) for p in paths]) / total
    emit, step = np.zeros((5, 3)), np.zeros((3, 3))
    for p, w in zip(paths, weight):
        np.add.at(emit, (seq, list(p)), w)
        np.add.at(step, (list(p[:-1]), list(p[1:])), w)
    counts = hmm_lm.expected_counts(chain, seq, np.array([0, 6]))
    assert np.allclose(counts.emit, emit) and np.allclose(counts.step, step) and abs(counts.like - math.log10(total)) < 1e-9
    # One more step of EM doesn't lower the likelihood of short sequences.
    flat = hmm_lm.expected_counts(chain, np.tile(seq, 4), np.arange(0, 25, 6))
    better = hmm_lm.Chain(hmm_lm.norm(flat.start), chain.resume, hmm_lm.norm(flat.step), hmm_lm.norm(flat.emit.T).T)
    assert hmm_lm.forward(better, np.tile(seq, 4), np.arange(0, 25, 6)).sum() >= flat.like - 1e-9
    assert hmm_lm.expected_counts(chain, seq[:0], np.array([0])).like == 0


def test_language_model_scores_of_the_whole_query(docs, monkeypatch):
    """What the query returns, from its own chain, by a plain forward pass over each text."""
    import math

    import numpy as np

    kept = {}
    fit, vocabulary = hmm_lm.baum_welch, hmm_lm.vocabulary
    monkeypatch.setattr(hmm_lm, "baum_welch", lambda *a: kept.setdefault("fit", fit(*a)))
    monkeypatch.setattr(hmm_lm, "vocabulary", lambda *a: kept.setdefault("words", vocabulary(*a)))
    out = hmm_lm.score(docs).select("doc_id", "base_score", "score").distinct().collect()
    (chain, _), (_, share) = kept["fit"], kept["words"]
    data = {r[0]: r[1] for r in hard_cases()}
    train = [r[1] for r in hard_cases() if zlib.crc32(str(r[0]).encode()) % 7 != 2]
    from thetaweave.llm.textkernel import texts_of
    import pyarrow as pa

    words = Counter(h for t in train for h in hmm_lm.tokens(texts_of(pa.array([t], pa.string())))[0].tolist())
    ends = len(train)
    often = sorted([h for h, c in words.items() if c >= hmm_lm.LEAST] + [hmm_lm.END] * (ends >= hmm_lm.LEAST))
    for r in out:
        h, g, _ = hmm_lm.tokens(texts_of(pa.array([data[r.doc_id]], pa.string())))
        classes = [often.index(x) if x in set(often) else len(often) + k for x, k in zip(h.tolist(), g.tolist())] + [len(often) + hmm_lm.GROUPS]
        total = a = None
        for c in classes:
            a = (chain.start if a is None else a @ chain.step) * chain.emit[c]
            total = (total or 0.0) + math.log10(a.sum()) - math.log10(share[c])
            a = a / a.sum()
        assert abs(r.score - r.base_score - total) < 1e-3 * max(1, abs(total)), (r, total)


def test_language_model_states_see_words_and_passes_go_on(spark, monkeypatch):
    import numpy as np

    # Two topics in words of one surface group, each more frequent than LEAST but none among the first 128.
    rnd = random.Random(9)
    word = lambda topic: f"{'qz'[topic]}{rnd.randrange(100, 300)}x"
    data = [(i, " ".join(word(i % 2) for _ in range(60))) for i in range(400)]
    docs = spark.createDataFrame(data, "doc_id long, text string")
    passes = []
    done = hmm_lm.one_pass
    monkeypatch.setattr(hmm_lm, "one_pass", lambda *a: passes.append(done(*a)) or passes[-1])
    out = hmm_lm.score(docs).where("held_out").collect()
    like = [p.like for p in passes[hmm_lm.FOLDS :]]
    assert len(like) >= hmm_lm.LEAST_PASSES and all(b >= a - 1e-4 * abs(a) for a, b in zip(like, like[1:])) and like[-1] - like[-2] <= hmm_lm.SETTLED * abs(like[-1])
    # Knowing the topic halves the choice of words: about log10(2) for each.
    assert np.mean([(r.score - r.base_score) / r.n_tokens for r in out]) > 0.25
    assert len(passes[0].emit) > 400


def test_media_round_trip(clashing):
    for r in media.text_to_media(clashing, with_file=True).collect():
        text = (dict((x[0], x[1]) for x in hard_cases())[r.doc_id] or "").encode()
        padded = text + bytes(64 - len(text) % 64 if len(text) % 64 or not text else 0)
        file = bytes(r.media)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(text), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:]))
        assert media.unpack(file) == padded and r.media_sha256 == hashlib.sha256(file).hexdigest() and r.media_bytes == len(file)
        assert all(file[k.start : k.stop] == padded[(i * 16) * 4096 : (i * 16) * 4096 + k.stop - k.start] for i, k in enumerate(r.keyframes))
    for bad in (b"", b"\0\0\0\5free", media.pack(b"x" * 64)[:-9]):
        with pytest.raises(ValueError):
            media.describe(bad)


def test_paths_compact_up_to_branching_nodes(spark):
    """Two documents repeat the first one; where a third leaves its way, the paths of all end."""
    rows_ = [(None, d, d, p, 10, (1, 1, p)) for d in (2, 3) for p in (0, 10, 20, 30)]
    schema = "edge long, d long, t long, pos int, n int, src struct<d: long, t: long, pos: int>"
    found = lambda data: sorted((r.d, r.start, r.stop, r.src_start) for r in debruijn_dedup.paths(spark.createDataFrame(data, schema)).collect())
    assert found(rows_) == [(2, 0, 40, 0), (3, 0, 40, 0)]
    # Document 4 goes from place 20 of the first one to its place 30.
    other = [(None, 4, 4, 0, 20, (1, 1, 0)), (None, 4, 4, 20, 10, (1, 1, 30))]
    assert found(rows_ + other) == [(2, 0, 20, 0), (2, 20, 30, 20), (2, 30, 40, 30), (3, 0, 20, 0), (3, 20, 30, 20), (3, 30, 40, 30), (4, 0, 20, 0), (4, 20, 30, 30)]


def test_mixing(clashing):
    out = mixing.copies(clashing).collect()
    sizes = Counter()
    for r in hard_cases():
        sizes[r[3]] += len(blank(r[1]))
    assert sorted((r.doc_id, r.size) for r in out) == sorted((r[0], len(blank(r[1]))) for r in hard_cases())
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    fill = dict(zip(order, mixing.water_fill([sizes[s] for s in order], [mixing.WEIGHTS[i % 3] for i in range(len(order))])))
    assert abs(sum(fill.values()) - min(1.5, 2) * sum(sizes.values())) < 1e-6
    for r in out:
        rate = fill[r.source] / sizes[r.source]
        assert r.source_size == sizes[r.source] and abs(r.target - fill[r.source]) < 1e-6
        assert int(rate) <= r.n_copies <= min(2, int(rate) + 1)
    again = mixing.copies(clashing).collect()
    assert sorted((r.doc_id, r.n_copies) for r in again) == sorted((r.doc_id, r.n_copies) for r in out)
    mixed = mixing.mix(clashing)
    assert mixed.columns == clashing.columns and Counter(r.doc_id for r in mixed.collect()) == +Counter({d: sum(r.n_copies for r in out if r.doc_id == d) for d in {r.doc_id for r in out}})


@pytest.mark.parametrize("how", ["grouped", "without repeats"])
def test_mixing_frames_that_are_shuffled(spark, docs, how):
    """The mix takes what copies() says, however the frame was made."""
    frame = docs.groupBy("doc_id").agg(*[F.first(c).alias(c) for c in docs.columns[1:]]) if how == "grouped" else docs.dropDuplicates()
    wide = frame.repartition(3, "source")
    want = Counter({r.doc_id: r.n_copies for r in mixing.copies(wide).collect()})
    assert Counter(r.doc_id for r in mixing.mix(wide).collect()) == +want


def test_targets_are_the_filled_ones(spark):
    rnd = random.Random(3)
    for case in range(6):
        sizes = {None if i == 7 else f"s{i}": rnd.choice([0, 1, 5, 40, 1000, 30000]) for i in range(rnd.randint(1, 9))}
        order = sorted(sizes, key=lambda s: (s is None, s or ""))
        fill = mixing.water_fill([sizes[s] for s in order], [mixing.WEIGHTS[i % 3] for i in range(len(order))])
        got = {r.source: (r.source_size, r.target, r.nth) for r in mixing.targets(spark.createDataFrame(list(sizes.items()), "source string, size long")).collect()}
        assert got == {s: (sizes[s], fill[i], i) for i, s in enumerate(order)}, (case, sizes)


def test_sharding(clashing):
    out = sharding.byte_shards(clashing).collect()
    text = {r[0]: (r[1] or "").encode() for r in hard_cases()}
    assert sorted(r.doc_id for r in out) == sorted(r[0] for r in hard_cases())
    load, slots = Counter(), defaultdict(list)
    for r in out:
        assert (r.size, r.text_crc32, r.law, r.grown_shard) == (len(text[r.doc_id]) + 1, zlib.crc32(text[r.doc_id]), "bytes", None)
        load[r.shard] += r.size
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values()) and set(slots) <= set(range(16))
    ordered = sorted(out, key=lambda r: (r.shard, r.slot))
    assert [r.doc_id for r in ordered] == sorted(r.doc_id for r in out)
    assert all(abs(sum(load[i] for i in range(k + 1)) - sum(load.values()) * (k + 1) / 16) <= max(r.size for r in out) for k in range(16))


def luhn(d):
    return sum(int(x) if i % 2 == 0 else (2 * int(x) - 9 if int(x) > 4 else 2 * int(x)) for i, x in enumerate(reversed(d))) % 10 == 0


PII = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def expected_spans(text):
    out = []
    for i, (k, p) in enumerate(PII.items()):
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            if k == "email" or k == "ip" and all(int(x) <= 255 for x in m[0].split(".")) or k == "card" and 14 <= len(d) <= 19 and luhn(d) or k == "phone" and 10 <= len(d) <= 15:
                out.append((m.start(), i, k, m.end()))
    return ",".join(f"{k}:{a}:{b}" for a, _, k, b in sorted(out))


def test_personal_data(spark):
    rnd = random.Random(4)
    data = [None, "", "a@b.co_x@y.z é 1.2.3.4.5.6.7.8 +1 (017) 555-7713", "9" * 9000 + " 4111 1111 1111 1111 " + "a" * 20000 + "@" + ".b" * 9000, "a@b" + ".c" * 20000, "1 " * 20000, "+1" + "(" * 20000, "4111-1111-1111-1111 5", "001.0002.255.256 1.2.3.0000255"]
    data += ["".join(rnd.choice("ab1290.@+-_ ()é\n" if i % 2 else "0123456789 -.+") for _ in range(rnd.randint(1, 80))) for i in range(800)]
    frame = spark.createDataFrame(list(enumerate(data)), "doc_id long, text string").withColumn("found", F.lit(1)).withColumn("email", F.lit("x"))
    for r in pii.detect(frame).collect():
        want = expected_spans(data[r.doc_id])
        assert hashlib.sha256(want.encode()).hexdigest() == r.base_sha256, data[r.doc_id][:80]
        assert set(filter(None, want.split(","))) <= set(r.spans.split(","))
    token = spark.createDataFrame([(1, 'token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" end')], "doc_id long, text string")
    assert "MapIn" not in pii.detect(token)._jdf.queryExecution().toString()
    prior, tables, post = pii.reliabilities([((1, 1, 1, 0, 1), 50.0), ((-1, -1, 0, 0, 1), 40.0), ((1, -1, 0, 0, 1), 5.0)])
    assert post[0] > 0.9 > 0.1 > post[1]


def test_personal_data_beyond_the_base(spark):
    mixed = "aB3dE5gH7jK9mN1pQ3sT5vW7xY9z+Ab/4"
    said = ['token = "9233A8ECF7C5B09FE5949719B6B82BC439E9329B" end', f"api_key: {mixed} end", "secret=" + "0a9B" * 40, "call me, tel. (030) 5557 7133 today", 'password: "tr0ub4dor&3" end']
    plain = ["see en/articles/2021/some-long-title-about-nothing end", "a" * 20000, "order 12 and 1234", "the token is here; the password: please"]
    base = ["a@b.com 4111 1111 1111 1111 +1 (701) 555-7713 10.20.30.40"] * 20
    data = [t for t in said for _ in range(8)] + plain + base
    spans = {r.doc_id: r.spans for r in pii.detect(spark.createDataFrame(list(enumerate(data)), "doc_id long, text string")).collect()}
    for i, value in enumerate(["9233A8ECF7C5B09FE5949719B6B82BC439E9329B", mixed, "0a9B" * 40, "(030) 5557 7133", "tr0ub4dor&3"]):
        at = said[i].index(value)
        assert spans[8 * i] == f"{'phone' if i == 3 else 'secret'}:{at}:{at + len(value)}", said[i][:60]
    assert all(spans[40 + i] == "" for i in range(4)), [spans[40 + i] for i in range(4)]
    assert spans[44].count(",") == 3


def test_toxicity_learns_without_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    out = QUERIES["op2_convolution"](spark, sf).join(labels, "doc_id").toPandas()
    held = out[out.held_out]
    rank, pos = held.score.rank(), held.toxic == 1
    auc = (rank[pos].sum() - pos.sum() * (pos.sum() + 1) / 2) / (pos.sum() * (~pos).sum())
    assert auc > 0.85 and ((held.predicted == 1) & ~pos).mean() < 0.05
    # Other labels of held-out rows change nothing.
    flipped = labels.withColumn("toxic", F.when(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    a, b = toxicity.train(docs, labels), toxicity.train(docs, flipped)
    assert (a.embed == b.embed).all() and a.scale == b.scale


def test_toxicity_thresholds_see_all_labelled_rows_that_the_fit_did_not(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang"), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.train(docs, labels, sample={1: 80, 0: 240})
    assert {"en", "fr", "de"} <= set(model.thresholds)
    usable = labels.where("toxic is not null").where(toxicity.may_learn()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    fitted = usable.orderBy("doc_id").limit(300).select("doc_id")
    counts = toxicity.counted(docs, usable, fitted, model).groupBy("toxic").agg(F.sum("n").alias("n")).collect()
    rest = usable.join(fitted, "doc_id", "left_anti").join(docs, "doc_id").groupBy("toxic").agg(F.count("*").alias("n")).collect()
    assert sorted(map(tuple, counts)) == sorted(map(tuple, rest))


EMPTY = {
    "op1": lambda s, d, b, x: decontaminate.contamination(d, b), "op2": lambda s, d, b, x: toxicity.scored(d, toxicity.train(d, x)), "op3": lambda s, d, b, x: pii.detect(d), "op4": lambda s, d, b, x: jaccard_join.join(d),
    "op5": lambda s, d, b, x: suffix_dedup.deduplicate(d), "op6": lambda s, d, b, x: debruijn_dedup.deduplicate(d), "op7": lambda s, d, b, x: hmm_lm.score(d), "op8": lambda s, d, b, x: media.text_to_media(d),
    "op9": lambda s, d, b, x: mixing.mix(d), "op9c": lambda s, d, b, x: mixing.copies(d), "op10": lambda s, d, b, x: sharding.byte_shards(d), "one": lambda s, d, b, x: jaccard_join.one_of_each(d),
}


@pytest.mark.parametrize("name", sorted(EMPTY))
def test_empty_tables_and_null_ids(spark, docs, name):
    bench, labels = spark.createDataFrame(bench_rows(), "item_id long, text string"), spark.createDataFrame([], "doc_id long, quality int, toxic int")
    none = docs.where("doc_id < 0")
    assert EMPTY[name](spark, none, bench, labels).count() == 0
    nulls = spark.createDataFrame([(None, None, None, None, None), (None, "a b c d e f", None, None, None), (None, None, None, None, None), (4, None, None, None, None)], SCHEMA)
    n = EMPTY[name](spark, nulls, bench.where("item_id < 0"), labels).count()
    assert n == 4 or name in ("op9", "one")


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_queries_against_their_twins(spark, small_dir, name):
    got = QUERIES[name](spark, small_dir).toPandas()
    want = duck(small_dir, ["documents", "benchmark", "labels"]).execute(ORACLES[name]).df()
    assert rows(got[list(want.columns)]) == rows(want)
