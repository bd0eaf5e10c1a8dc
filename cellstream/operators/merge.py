"""Channels, ordered merging, and checks of partition isolation."""

from __future__ import annotations

from collections import deque
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def hash_split(df: DataFrame, key: str, channels: int) -> DataFrame:
    """Rows dealt to channels by the key's hash; equal keys share a channel."""
    return df.repartition(channels, key)


def ordered_merge(df: DataFrame, t: str = "t", mode: str = "batch", channel: Column | None = None) -> DataFrame:
    """Rows of all partitions in time order.

    ``batch``: a range exchange and a sort; the way for a finished input, where all rows
    come out.  ``queue``: only rows up to the least high-water mark of all channels, as
    queues release them; ``held_back`` has the rest.  ``flush``: as ``queue``, with idle
    channels counted as having reached the greatest time seen, so nothing is held back.
    """
    if mode == "batch":
        return df.orderBy(t)
    return _levelled(df, t, mode, channel).filter(F.col(t) <= F.col("_level")).drop("_c", "_level").orderBy(t)


def held_back(df: DataFrame, t: str = "t", channel: Column | None = None) -> DataFrame:
    """Rows that queues still hold: those above the least high-water mark of all channels."""
    return _levelled(df, t, "queue", channel).filter(F.col(t) > F.col("_level")).drop("_c", "_level")


def _levelled(df: DataFrame, t: str, mode: str, channel: Column | None) -> DataFrame:
    marked = df.withColumn("_c", channel if channel is not None else F.spark_partition_id())
    tops = marked.groupBy("_c").agg(F.max(t).alias("_top"))
    level = tops.agg((F.min if mode == "queue" else F.max)("_top").alias("_level"))
    return marked.crossJoin(F.broadcast(level))  # one row


class MergeQueues:
    """One queue a channel; the least front goes out while no queue is empty.  ``flush`` declares channels idle."""

    def __init__(self, channels: int):
        self.queues = [deque() for _ in range(channels)]
        self.idle: set[int] = set()

    def push(self, channel: int, t: int, row: object = None) -> list[tuple[int, object]]:
        self.idle.discard(channel)
        self.queues[channel].append((t, row))
        return self._release()

    def _release(self) -> list[tuple[int, object]]:
        out = []
        while True:
            waiting = [i for i in range(len(self.queues)) if i not in self.idle or self.queues[i]]
            if not waiting or any(not self.queues[i] for i in waiting):
                return out
            i = min(waiting, key=lambda i: self.queues[i][0][0])
            out.append(self.queues[i].popleft())

    def flush(self) -> list[tuple[int, object]]:
        """Lets the others go on without the channels that are empty now."""
        self.idle = {i for i, q in enumerate(self.queues) if not q}
        return self._release()


def order_violations(df: DataFrame, t: str = "t") -> DataFrame:
    """Times that more than one output row has."""
    return df.groupBy(t).agg(F.count(F.lit(1)).alias("n")).filter("n > 1")


def isolation_violations(df: DataFrame, key: str, t: str = "t") -> DataFrame:
    """Times at which more than one key has output: temporal isolation says none."""
    return df.groupBy(t).agg(F.count_distinct(key).alias("keys")).filter("keys > 1")


def spatial_difference(before: DataFrame, after: DataFrame, key: str, edited: object) -> DataFrame:
    """Rows of other keys that an edit of one key changed: spatial isolation says none."""
    a, b = (d.filter(F.col(key) != F.lit(edited)) for d in (before, after))
    return a.exceptAll(b).unionByName(b.exceptAll(a))


def check_incremental(make: Callable[[DataFrame], DataFrame], df: DataFrame, t: str, cut: int) -> DataFrame:
    """Rows up to a time that differ between the whole input and the input cut there."""
    whole, part = make(df).filter(F.col(t) <= cut), make(df.filter(F.col(t) <= cut))
    return whole.exceptAll(part).unionByName(part.exceptAll(whole))


def sheet_current_map(df: DataFrame, key: str, value: str, t: str = "t") -> DataFrame:
    """The key-map reading of a cell: every key with its current value."""
    return df.groupBy(key).agg(F.max_by(value, t).alias(value), F.max(t).alias(t))


def per_key_rank(df: DataFrame, key: str, order: list[Column], k: int) -> DataFrame:
    """The first k rows of every key; Spark prunes groups below the window."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(key).orderBy(*order))).filter(F.col("rank") <= k)
