"""Corpus pipeline: documents to shards.

Five stages, each over all that the one before kept: documents that the toxicity classifier rejects
go, one document of each group of near duplicates stays, documents that hold benchmark passages go,
sources are mixed to their target weights, and the mix is cut into shards of equal bytes.

SQL can't express the trained first stage, so there is no twin; tests compare each stage with a
plain computation on its own input.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from thetaweave.llm import decontaminate, jaccard_join, mixing, sharding, toxicity
from thetaweave.llm.store import fresh, materialize

ORACLE_SQL = None


def accepted(spark, docs, sf_dir):
    """Documents whose toxicity score stays under the threshold of their language."""
    model = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    score = fresh(docs.columns, "score")
    rejected = toxicity.flag("lang", score, model) if "lang" in docs.columns else F.col(score) >= toxicity.CUT
    return toxicity.scored(docs, model, score).where(~rejected).select(*[f"`{c}`" for c in docs.columns])


def distinct_documents(spark, docs, sf_dir):
    """Of every component of near duplicates, the document with the smallest id."""
    return jaccard_join.one_of_each(docs)


def decontaminated(spark, docs, sf_dir):
    """Documents that share no run of ten words, or no whole shorter item, with the benchmark."""
    benchmark = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    held = decontaminate.added(docs.columns)["contaminated"]
    return decontaminate.contamination(docs, benchmark, keep=docs.columns).where(f"not `{held}`").select(*[f"`{c}`" for c in docs.columns])


def mixed(spark, docs, sf_dir):
    """The documents of the mix, repeated as often as it takes them."""
    return mixing.mix(docs)


def sharded(spark, docs, sf_dir):
    """The shard and slot of every document of the mix."""
    return sharding.byte_shards(docs)


STAGES = [("toxicity", accepted), ("near duplicates", distinct_documents), ("decontamination", decontaminated), ("mixing", mixed), ("sharding", sharded)]


def run(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name.replace(" ", "_"))
    return STAGES[-1][1](spark, docs, sf_dir)
