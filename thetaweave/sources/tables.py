"""Readers, replay, sinks, and the derived views that the workloads join."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "orc", "json", "csv", "text")


def scan(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A given table, zone-less timestamps read as UTC, only the asked columns."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if columns:
        df = df.select(*columns)
    zoneless = [f.name for f in df.schema if f.dataType.simpleString() == "timestamp_ntz"]
    return df.withColumns({c: F.col(c).cast("timestamp") for c in zoneless}) if zoneless else df


def read(spark: SparkSession, path: str, kind: str = "parquet", schema=None, **options) -> DataFrame:
    """Any of Spark's file formats; text formats need the schema, so that no pass infers it."""
    if kind not in FORMATS:
        raise ValueError(f"unknown format {kind!r}")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema else reader).format(kind).load(path)


def message_bus(spark: SparkSession, servers: str, topic: str) -> DataFrame:
    """A Kafka topic as a stream; the connector must be on the class path."""
    return spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).load()


def rate(spark: SparkSession, per_second: int) -> DataFrame:
    """Tuples made at run time."""
    return spark.readStream.format("rate").option("rowsPerSecond", per_second).load()


def shared_folder(spark: SparkSession) -> str:
    """A new folder under the one that the cluster shares; where none is named, a local one, on one machine only."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="thetaweave-")
        spark.sparkContext.setCheckpointDir(root)
    return f"{root.rstrip('/')}/{uuid.uuid4().hex}"


def replay(df: DataFrame, order: str, files: int) -> DataFrame:
    """df as a stream: dealt by ranges of `order` to files, one of which is a batch."""
    spark, path = df.sparkSession, shared_folder(df.sparkSession)
    lo, hi = df.agg(F.min(order), F.max(order)).first()
    width = max(1, ((hi or 0) - (lo or 0)) // files + 1)
    for i in range(files):  # one write each, so that modification times give the order of replay
        part = df.where((F.col(order) >= (lo or 0) + i * width) & (F.col(order) < (lo or 0) + (i + 1) * width))
        part.coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a streaming frame over all that is available and returns what it wrote."""
    spark, path = stream.sparkSession, shared_folder(stream.sparkSession)
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", path + "-state").outputMode(mode).trigger(availableNow=True).start()
    else:
        schema = stream.schema

        def put(batch, batch_id):
            batch.write.mode("overwrite").parquet(path)

        query = stream.writeStream.foreachBatch(put).option("checkpointLocation", path + "-state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema if mode == "append" else schema).parquet(path)


def write(df: DataFrame, path: str, kind: str = "parquet", by: list[str] | None = None) -> None:
    """A file sink, or 'noop' for timing."""
    out = df.write.format(kind).mode("overwrite")
    (out.partitionBy(*by) if by else out).save(*([] if kind == "noop" else [path]))


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """seq, ts, v, k, et, u; event_id is dense and in order of arrival."""
    raw = scan(spark, sf_dir, "events")
    return raw.select(F.col("event_id").alias("seq"), "ts", F.col("value").alias("v"), F.get_json_object("props", "$.k").cast("int").cast("double").alias("k"), F.col("event_type").alias("et"), F.col("user_id").alias("u"))


def items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items in total arrival order: seq, ts, qty, price, net, side."""
    from thetaweave.operators.router import assign_arrival

    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    raw = scan(spark, sf_dir, "lineitem", [*order, "l_quantity", "l_extendedprice", "l_discount"])
    flat = assign_arrival(raw, order)
    return flat.select("seq", F.col("l_shipdate").alias("ts"), F.col("l_quantity").cast("double").alias("qty"), F.col("l_extendedprice").cast("double").alias("price"), (F.col("l_extendedprice") * (1 - F.col("l_discount"))).cast("double").alias("net"), (F.col("l_suppkey") % 2).cast("int").alias("side"))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    from thetaweave.operators.router import assign_arrival

    raw = scan(spark, sf_dir, "orders", ["o_orderkey", "o_orderdate", "o_totalprice", "o_orderpriority", "o_orderstatus"])
    return assign_arrival(raw, ["o_orderdate", "o_orderkey"]).select("seq", F.col("o_orderdate").alias("ts"), F.col("o_totalprice").cast("double").alias("price"), F.col("o_orderpriority").alias("prio"), F.col("o_orderstatus").alias("status"))


LCG = (1103515245, 12345, 2147483648)
LCG_B = (69069, 1, 4294967296)


def synthetic(spark: SparkSession, n: int, overlap: float = 1.0) -> DataFrame:
    """n tuples made by integer recurrences: seq, side, x, y; the R side is shifted so that fewer pairs match."""
    a, c, m = LCG
    b, e, q = LCG_B
    shift = int((1 - overlap) * m)
    base = spark.range(n).select(F.col("id").alias("seq"), (F.col("id") % 2).cast("int").alias("side"), ((F.col("id") * a + c) % m).alias("x"), ((F.col("id") * b + e) % q).alias("y"))
    return base.select("seq", "side", (F.col("x") + F.when(F.col("side") == 0, F.lit(shift)).otherwise(F.lit(0))).cast("double").alias("x"), F.col("y").cast("double").alias("y"))
