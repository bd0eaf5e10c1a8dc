"""Universal time: strictly increasing timestamps over all inputs, outside the compiler."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T


def micros(df: DataFrame, time: str) -> Column:
    """A time column as microseconds; zone-less timestamps count as the session's time."""
    kind = df.schema[time].dataType
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.unix_micros(F.col(time).cast("timestamp"))
    return F.col(time).cast("long")


def time_violations(df: DataFrame, t: str = "t") -> DataFrame:
    """Timestamps that occur more than once; empty where universal time holds.  One partial aggregation, no sort."""
    return df.groupBy(t).agg(F.count(F.lit(1)).alias("n")).filter("n > 1")


def inject_time(df: DataFrame, base: Column, order: list[Column], out: str = "t") -> DataFrame:
    """Unique times for rows whose time is coarse: the base plus a row number among rows of the same base.

    ``order`` must tell rows apart as far as they differ; a coarse time unit, such as a
    day, is one sort group.
    """
    w = Window.partitionBy("_base").orderBy(*order)
    return df.withColumn("_base", base).withColumn(out, F.col("_base") + F.row_number().over(w)).drop("_base")


def split_late(df: DataFrame, arrival: str, t: str, slack: int) -> tuple[DataFrame, DataFrame]:
    """(in time, late): a row is late if a row that arrived before it is more than ``slack`` ahead.

    The high-water mark is a running maximum over arrival order, taken per arrival slice
    and carried over slices, so no task sorts the whole input.
    """
    span = max(1, slack) * 16
    marked = df.withColumn("_slice", F.expr(f"`{arrival}` div {span}"))
    tops = marked.groupBy("_slice").agg(F.max(t).alias("_top"))  # one row a slice
    carry = tops.withColumn("_before", F.max("_top").over(Window.orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1))).select("_slice", "_before")
    local = F.max(t).over(Window.partitionBy("_slice").orderBy(arrival, t).rowsBetween(Window.unboundedPreceding, -1))
    seen = marked.join(carry, "_slice").withColumn("_seen", F.greatest(local, F.col("_before")))
    late = F.col("_seen").isNotNull() & (F.col(t) < F.col("_seen") - slack)
    keep = [*df.columns]
    return seen.filter(~late).select(*keep), seen.filter(late).select(*keep)


class UniversalTime:
    """Modes: ``assert`` (times must be unique, else ValueError), ``inject`` (make them unique), ``reorder`` (drop and log what is too late)."""

    def __init__(self, mode: str = "assert", slack: int = 0, tie_break: list[str] | None = None):
        if mode not in ("assert", "inject", "reorder"):
            raise ValueError(mode)
        self.mode, self.slack, self.tie_break = mode, slack, tie_break or []

    def apply(self, df: DataFrame, time: str, arrival: str | None = None) -> tuple[DataFrame, DataFrame | None]:
        """The rows with ``t``, and the late log (None but for ``reorder``)."""
        with_t = df.withColumn("t", micros(df, time))
        if self.mode == "inject":
            return inject_time(with_t, F.col("t"), [F.col(c) for c in self.tie_break or df.columns]), None
        if self.mode == "reorder":
            return split_late(with_t, arrival or "t", "t", self.slack)
        if not with_t.isStreaming and (shared := time_violations(with_t).limit(1).collect()):
            raise ValueError(f"{shared[0]['n']} rows have the time {shared[0]['t']}")
        return with_t, None


def epochs(log: DataFrame, key: list[str], mark: Column) -> DataFrame:
    """``log`` with the number of the punctuation that next fires after each row of the key; rows after the last have none."""
    count = F.sum(F.when(mark, 1).otherwise(0)).over(Window.partitionBy(*key).orderBy("t").rowsBetween(Window.unboundedPreceding, -1))
    return log.withColumn("epoch", F.coalesce(count, F.lit(0)))
