"""Tables as streams: loading, tagging with a side, splitting at fixed rates, file and rate streams, sinks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table with its time zone free timestamps read as UTC."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    for f in df.schema.fields:
        if isinstance(f.dataType, T.TimestampNTZType):
            df = df.withColumn(f.name, F.col(f.name).cast("timestamp"))
    return df


def micros(ts: str | Column) -> Column:
    return F.unix_micros(F.col(ts) if isinstance(ts, str) else ts)


def json_key() -> Column:
    return F.get_json_object("props", "$.k").cast("long")


def event_streams(spark: SparkSession, sf_dir: str, a_type: str = "view", b_type: str = "purchase", key: Column | None = None) -> DataFrame:
    """Events of two types as streams A and B: side, id, key, t (microseconds), value."""
    e = load(spark, sf_dir, "events").where(F.col("event_type").isin(a_type, b_type))
    side = F.when(F.col("event_type") == a_type, "A").otherwise("B")
    return e.select(side.alias("side"), F.col("event_id").alias("id"), (key if key is not None else F.col("user_id")).alias("key"), micros("ts").alias("t"), "value")


def slot_split(spark: SparkSession, sf_dir: str, unit: int, la: int, two_keys: bool = False) -> DataFrame:
    """All events, of every `unit` arrivals exactly `la` in stream A; key is the JSON payload's k.

    two_keys: A's keys come from twice as many values, so A and B differ in selectivity."""
    e = load(spark, sf_dir, "events")
    side = F.when((F.col("event_id") * 7919) % unit < la, "A").otherwise("B")
    k = json_key()
    key = F.when(side == "A", k + 100 * ((F.col("event_id") / 7).cast("long") % 2)).otherwise(k) if two_keys else k
    return e.select(side.alias("side"), F.col("event_id").alias("id"), key.alias("key"), micros("ts").alias("t"), "value")


def order_ship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders (A, by order date) and their lines (B, by ship date), ties broken on every column."""
    o = load(spark, sf_dir, "orders").select(F.lit("A").alias("side"), F.col("o_orderkey").alias("id"), F.col("o_orderkey").alias("key"), micros("o_orderdate").alias("t"), F.col("o_totalprice").alias("value"))
    li = load(spark, sf_dir, "lineitem").select(F.lit("B").alias("side"), (F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("id"), F.col("l_orderkey").alias("key"), micros("l_shipdate").alias("t"), F.col("l_extendedprice").alias("value"))
    return o.unionByName(li)


def file_stream(spark: SparkSession, path: str, schema: T.StructType, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def rate_stream(spark: SparkSession, rows_per_second: int) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def kafka_stream(spark: SparkSession, servers: str, topic: str, schema: T.StructType) -> DataFrame:
    """JSON messages of a topic; needs the Kafka connector on the class path."""
    raw = spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).load()
    return raw.select(F.from_json(F.col("value").cast("string"), schema).alias("v"), F.col("timestamp").alias("accepted")).select("v.*", "accepted")


def write_by_tick(df: DataFrame, path: str) -> None:
    df.repartition("tick").write.partitionBy("tick").mode("overwrite").parquet(path)


def idempotent_batches(path: str):
    """A foreachBatch function: each batch owns the directory of its number, so a retry replaces it."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return put
