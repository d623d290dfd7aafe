"""Each stage of the corpus pipeline against a plain computation on its own input."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tests.llm.test_operators import SCHEMA, alnum, bench_rows, blank, expected_components, expected_hits, hard_cases
from thetaweave.llm import mixing, toxicity
from thetaweave.llm.store import materialize

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages(spark, small_dir):
    docs = spark.read.parquet(f"{small_dir}/documents.parquet")
    steps = []
    for name, stage in corpus_pipeline.STAGES:
        out = materialize(stage(spark, docs, small_dir), "stage")
        steps.append((name, docs, out))
        docs = out
    assert [s[0] for s in steps] == ["toxicity", "near duplicates", "decontamination", "mixing", "sharding"]
    assert all(out.columns == COLUMNS for _, _, out in steps[:-1])

    _, before, after = steps[0]
    model = toxicity.train(before, spark.read.parquet(f"{small_dir}/labels.parquet"))
    bad = {r.doc_id for r in toxicity.scored(before, model).where(toxicity.flag("lang", "score", model)).collect()}
    assert {r.doc_id for r in after.collect()} == {r.doc_id for r in before.collect()} - bad

    _, before, after = steps[1]
    want = {c[2] for c in expected_components([(r.doc_id, r.text) for r in before.collect()])}
    assert sorted(r.doc_id for r in after.collect()) == sorted(want)

    _, before, after = steps[2]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{small_dir}/benchmark.parquet").collect()]
    windows = {tuple(w[i : i + 10]) for _, t in items for w in [alnum(t)] for i in range(max(1, len(w) - 9))}
    clean = lambda t: not any(tuple(w[i : i + 10]) in windows for w in [alnum(t)] for i in range(len(w)))
    assert all(len(alnum(t)) >= 10 for _, t in items) and expected_hits("", items)[4] is False
    assert {r.doc_id for r in after.collect()} == {r.doc_id for r in before.collect() if clean(r.text)}

    _, before, after = steps[3]
    copies = {r.doc_id: r.n_copies for r in mixing.copies(before).collect()}
    assert Counter(r.doc_id for r in after.collect()) == +Counter(copies)
    assert all(len(blank(r.text)) >= 0 for r in before.take(1))

    _, before, after = steps[4]
    assert after.count() == before.count()
    load = [r.b for r in after.groupBy("shard").agg(F.sum("size").alias("b")).collect()]
    assert len(load) == 16 and max(load) - min(load) <= 2 * after.agg(F.max("size")).first()[0]

    whole = corpus_pipeline.run(spark, small_dir)
    assert sorted(map(tuple, whole.select("doc_id", "shard", "slot").collect())) == sorted(map(tuple, after.select("doc_id", "shard", "slot").collect()))


@pytest.fixture(scope="module")
def hard_dir(spark, tmp_path_factory):
    """Tables of hard cases: nulls, empty and long texts, repeats, every output name as a column."""
    path = f"{tmp_path_factory.mktemp('hard')}"
    docs = spark.createDataFrame([*hard_cases(), (None, None, None, None, None), (None, "one two", None, "s1", 7)], SCHEMA)
    for c in ("score", "vid", "component_id", "n_hit", "items", "contaminated", "_row", "_n", "shard", "slot", "size", "at", "hits", "label"):
        docs = docs.withColumn(c, F.lit(f"{c}!"))
    docs.repartition(3).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(bench_rows(), "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    labels = [(i, 1, int(i % 5 == 0)) for i in range(0, 40, 2)] + [(None, 1, 1), (3, 1, None)]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


def test_stages_on_hard_cases(spark, hard_dir):
    docs = spark.read.parquet(f"{hard_dir}/documents.parquet")
    names = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, docs = docs, materialize(stage(spark, docs, hard_dir), "hard")
        assert docs.columns == names
        texts = lambda df: Counter((r.doc_id, r.text) for r in df.select("doc_id", "text").collect())
        was, now = texts(before), texts(docs)
        assert set(now) <= set(was)
        if name == "near duplicates":
            named = [(d, t) for (d, t), n in was.items() if d is not None]
            assert {d for d, _ in now if d is not None} == {c[2] for c in expected_components(named)}
        if name == "decontamination":
            clean = {(d, t) for d, t in was if not expected_hits(t, bench_rows())[4]}
            assert set(now) == clean and all(now[k] == was[k] for k in clean)
        if name == "mixing":
            assert all(n <= 2 * was[k] for k, n in now.items())
    out = corpus_pipeline.STAGES[-1][1](spark, docs, hard_dir)
    assert out.count() == docs.count()


def test_stages_on_empty_tables(spark, hard_dir, tmp_path):
    for t in ("documents", "benchmark", "labels"):
        spark.read.parquet(f"{hard_dir}/{t}.parquet").where("1 = 0").write.parquet(f"{tmp_path}/{t}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
