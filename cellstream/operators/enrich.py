"""Joins around a sheet: quasi-static tables, as-of values, ranges, intervals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def enrich(df: DataFrame, dim: DataFrame, on: str, dim_key: str, columns: list[str], most_rows: int = 1_000_000) -> DataFrame:
    """Left join with a dimension; broadcast only if its row count, which is checked, is small."""
    side = dim.select(F.col(dim_key).alias("_dk"), *columns)
    if side.limit(most_rows + 1).count() <= most_rows:
        side = F.broadcast(side)
    return df.join(side, F.col(on) == F.col("_dk"), "left").drop("_dk")


def asof_last(left: DataFrame, right: DataFrame, key: str, columns: list[str], t: str = "t", before: bool = False) -> DataFrame:
    """Each left row with the last right values at or before its time (or only before it), by one log instead of a range join.

    Right rows of one time are in the order of their values.
    """
    a = left.withColumn("_side", F.lit(1))
    b = right.select(key, t, F.struct(*columns).alias("_r")).withColumn("_side", F.lit(2 if before else 0))
    log = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(t, "_side", "_r").rowsBetween(Window.unboundedPreceding, 0)
    seen = log.withColumn("_r", F.last("_r", True).over(w)).filter("_side = 1")
    return seen.select(*left.columns, *[F.col("_r")[c].alias(c) for c in columns])


def asof_sliced(left: DataFrame, right: DataFrame, columns: list[str], slice_us: int, t: str = "t") -> DataFrame:
    """``asof_last`` without a key: time is cut into slices, and the last values of a slice are carried over (one row a slice).

    Right rows of one time are in the order of their values, within a slice and for what is carried over.
    """
    b = right.select(t, F.struct(*columns).alias("_r")).withColumn("_side", F.lit(0))
    log = left.withColumn("_side", F.lit(1)).unionByName(b, allowMissingColumns=True).withColumn("_s", F.expr(f"`{t}` div {slice_us}L"))
    ends = log.groupBy("_s").agg(F.max(F.when(F.col("_r").isNotNull(), F.struct(F.col(t).alias("t"), "_r")))["_r"].alias("_end"))
    carry = ends.select("_s", F.last("_end", True).over(Window.orderBy("_s").rowsBetween(Window.unboundedPreceding, -1)).alias("_before"))
    local = F.last("_r", True).over(Window.partitionBy("_s").orderBy(t, "_side", "_r").rowsBetween(Window.unboundedPreceding, 0))
    seen = log.join(carry, "_s").withColumn("_now", F.coalesce(local, F.col("_before"))).filter("_side = 1")
    return seen.select(*left.columns, *[F.col("_now")[c].alias(c) for c in columns])


def range_join(df: DataFrame, value: Column, ranges: list[tuple[float, float | None, float]], out: str) -> DataFrame:
    """Rows with the payload of the range [low, high) their value is in; the ranges are a short list of the caller's."""
    spark = df.sparkSession
    side = spark.createDataFrame([(float(a), None if b is None else float(b), float(c)) for a, b, c in ranges], f"_lo double, _hi double, {out} double")
    v = value.cast("double")
    return df.join(F.broadcast(side), (v >= F.col("_lo")) & (F.col("_hi").isNull() | (v < F.col("_hi"))), "left").drop("_lo", "_hi")


def interval_join(left: DataFrame, right: DataFrame, key: str, before: int, out: list[str], t: str = "t") -> DataFrame:
    """Pairs of a key whose right row lies at most ``before`` before the left row, by time slices of that length."""
    a = left.withColumn("_b", F.expr(f"`{t}` div {before}L")).withColumn("_s", F.explode(F.array(F.col("_b"), F.col("_b") - 1)))
    b = right.select(F.col(key), F.col(t).alias("_rt"), *out).withColumn("_s", F.expr(f"_rt div {before}L"))
    return a.join(b, [key, "_s"]).filter((F.col("_rt") <= F.col(t)) & (F.col("_rt") > F.col(t) - before)).drop("_s", "_b")
