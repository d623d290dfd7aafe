"""One query for each operator, over whole tables, with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from thetaweave.llm import debruijn_dedup, decontaminate, hmm_lm, jaccard_join, media, mixing, pii, sharding, suffix_dedup, toxicity
from thetaweave.llm.sql import ORACLES


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.drop("items")


def op2_convolution(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = toxicity.train(docs, table(spark, sf_dir, "labels"))
    out = toxicity.scored(docs, model)
    held = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 3 == 1
    return out.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= toxicity.CUT).cast("int").alias("predicted"), toxicity.flag("lang", "score", model).alias("flagged"))


def op3_weak_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.detect(table(spark, sf_dir, "documents"))


def op4_tile_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.join(table(spark, sf_dir, "documents"))


def op5_suffix_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.deduplicate(table(spark, sf_dir, "documents"))


def op6_debruijn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return debruijn_dedup.deduplicate(table(spark, sf_dir, "documents"))


def op7_hidden_markov(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hmm_lm.score(table(spark, sf_dir, "documents"))


def op8_iso_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.text_to_media(table(spark, sf_dir, "documents"))


def op9_systematic_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixing.copies(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("n_copies")).alias("taken"))


def op10_byte_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.byte_shards(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_winnowing, op2_convolution, op3_weak_labels, op4_tile_join, op5_suffix_array, op6_debruijn, op7_hidden_markov, op8_iso_media, op9_systematic_mix, op10_byte_shards)}
