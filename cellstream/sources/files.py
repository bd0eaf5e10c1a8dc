"""Files in and out, batch and streaming."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options: str) -> DataFrame:
    """Parquet, csv, json, orc or text."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def stream_files(spark: SparkSession, path: str, schema, kind: str = "parquet", per_trigger: int = 1) -> DataFrame:
    """A directory as a stream, ``per_trigger`` files a micro-batch in order of modification."""
    return spark.readStream.format(kind).schema(schema).option("maxFilesPerTrigger", per_trigger).load(path)


def rate(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def socket(spark: SparkSession, host: str, port: int) -> DataFrame:
    return spark.readStream.format("socket").option("host", host).option("port", port).load()


def kafka(spark: SparkSession, servers: str, topic: str, **options: str) -> DataFrame:
    """Needs Spark's Kafka package on the class path."""
    return spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).options(**options).load()


def replay(df: DataFrame, t: str, path: str, batches: int) -> None:
    """Writes a table as files in time order, one a micro-batch: a range exchange, then a file for each range."""
    parts = df.repartitionByRange(batches, t).sortWithinPartitions(t)
    parts.write.mode("append").parquet(path)


def write_keyed(df: DataFrame, path: str, key: str) -> None:
    df.repartition(key).write.partitionBy(key).mode("overwrite").parquet(path)


def noop(df: DataFrame) -> None:
    """Works everything out and keeps nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, t (microseconds), user_id, event_type, value decimal(18,2), k int."""
    e = table(spark, sf_dir, "events")
    return e.select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"), "user_id", "event_type", F.col("value").cast("decimal(18,2)").alias("value"), F.get_json_object("props", "$.k").cast("int").alias("k"))
