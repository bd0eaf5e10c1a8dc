"""Contiguous shards of balanced byte size from global prefix sums, in DataFrame operations only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import written


def running_bytes(sized: DataFrame, order: list[str], size: str, rows_per_part: int = 500_000) -> DataFrame:
    """``sized`` with _start (bytes of all rows before it in the order) and _place (rows before it).

    Rows are dealt by ranges of the order; each range's total is taken first, ranges are
    summed up (one row for each range), and rows run on from their range's start.  A row
    number breaks ties, so equal rows get different places.
    """
    n = sized.count()
    parts = max(1, -(-n // rows_per_part))
    salt = F.xxhash64(*sized.columns)  # equal keys may fill several ranges
    ranged = written(sized.repartitionByRange(max(parts, 8), *order, salt).withColumn("_part", F.spark_partition_id()), "ranged")
    local = Window.partitionBy("_part").orderBy(*order, F.xxhash64(*sized.columns)).rowsBetween(Window.unboundedPreceding, 0)
    totals = ranged.groupBy("_part").agg(F.sum(size).alias("_bytes"), F.count(F.lit(1)).alias("_rows"))
    upto = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # one row for each range
    starts = totals.select("_part", F.coalesce(F.sum("_bytes").over(upto), F.lit(0)).alias("_b0"), F.coalesce(F.sum("_rows").over(upto), F.lit(0)).alias("_r0"))
    out = ranged.withColumns({"_sum": F.sum(size).over(local), "_nth": F.row_number().over(local)}).join(F.broadcast(starts), "_part")
    return out.select(*sized.columns, (F.col("_b0") + F.col("_sum") - F.col(size)).alias("_start"), (F.col("_r0") + F.col("_nth") - 1).alias("_place"))


def shard_by_bytes(sized: DataFrame, order: list[str], size: str, shards: int) -> DataFrame:
    """``sized`` with shard and slot (gapless from 0 in each shard).

    A row belongs to the shard in whose equal share of all bytes its middle byte falls;
    shards are contiguous in the order and differ from the mean by one row at most.
    Sizes must be positive.  An empty table gives no rows; null order keys come first.
    """
    placed = running_bytes(sized, order, size)
    total = sized.agg(F.coalesce(F.sum(size), F.lit(1)).alias("_total"))
    middle: Column = (F.col("_start") * 2 + F.col(size)).cast("decimal(38,0)")
    cut = placed.crossJoin(F.broadcast(total)).withColumn("shard", F.least(F.lit(shards - 1), F.floor(middle * shards / (F.col("_total") * 2)).cast("int")))
    cut = written(cut, "cut")
    first = cut.groupBy("shard").agg(F.min("_place").alias("_first"))  # one row for each shard
    return cut.join(F.broadcast(first), "shard").select(*sized.columns, "shard", (F.col("_place") - F.col("_first")).alias("slot"))


def shard_documents(docs: DataFrame, key: str, text: str, shards: int = 8) -> DataFrame:
    """Rows (key, size, text_crc32, shard, slot) in the order of the key.

    size is the text's UTF-8 bytes plus one; null text counts as no bytes, with the
    checksum of nothing (0).  Only keys, sizes and checksums leave the scan.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    sized = docs.select(F.col(key).alias(key), (F.octet_length(body) + F.lit(1)).cast("long").alias("size"), F.crc32(body.cast("binary")).alias("text_crc32"))
    return shard_by_bytes(sized, [key], "size", shards)
