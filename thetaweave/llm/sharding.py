"""Contiguous shards of near-equal byte size, from global prefix sums.

Documents stand in the order of doc_id.  Every range of that order adds its total to a small
table; the running totals give each document the number of bytes before it, and cuts at equal
multiples of total / shards give the shard.  DataFrame functions only.

Defined results: a null text weighs 1 byte and has the checksum of the empty text; null ids
come last; repeated rows keep slots of their own; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thetaweave.llm.prefix_order import ranged, with_offsets

SHARDS = 16


def byte_shards(docs: DataFrame, shards: int = SHARDS) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every document."""
    text = F.coalesce(F.col("text"), F.lit(""))
    sized = docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).cast("long").alias("text_crc32")).withColumn("one", F.lit(1))
    parts = ranged(sized, ["doc_id"], "shards")
    placed = with_offsets(parts, ["doc_id"], {"bytes_before": "size", "rows_before": "one"}, [])
    total = parts.agg(F.sum("size")).first()[0] or 1
    # The middle of a document decides, so each cut is off by half a document at most.
    shard = F.expr(f"cast(least((bytes_before * 2 + size) * {shards} div {2 * total}, {shards - 1}) as int)")
    cut = placed.withColumn("shard", shard)
    heads = cut.groupBy("shard").agg(F.min("rows_before").alias("head")).withColumnRenamed("shard", "_s")
    done = cut.join(F.broadcast(heads), F.col("shard") == F.col("_s"))
    return done.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("rows_before") - F.col("head")).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
