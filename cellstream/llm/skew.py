"""Joins and groups that stay even when one key holds a great share of all rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: A key is hot if it has more than one in SHARE of all rows, so there are fewer than SHARE of them.
SHARE = 500
#: Keys whose values are copied for their rows, at most.
COPIED = 100_000


def join_hot(rows: DataFrame, values: DataFrame, on: str, size: str, total: int) -> DataFrame:
    """Inner join of ``rows`` with ``values`` (one row a key, of few narrow columns).

    ``size`` names the column of ``values`` that counts a key's rows, ``total`` is the
    count of all.  Rows of hot keys stay where they are and meet their values by a
    broadcast of fewer than ``SHARE`` rows; the rest meet by a shuffle.  Null keys match
    nothing.
    """
    limit = total // SHARE
    hot, cold = values.filter(F.col(size) > limit), values.filter(F.col(size) <= limit)
    rest = rows.join(F.broadcast(hot.select(on)), on, "left_anti")
    return rows.join(F.broadcast(hot), on).unionByName(rest.join(cold, on))


def join_salted(rows: DataFrame, values: DataFrame, on: str, total: int, per: int = 4000) -> DataFrame:
    """Inner join of ``rows`` with ``values`` (one row a key, perhaps wide); a key with many rows gets a copy of its value for every ``per`` of them.

    The copies are at most ``total`` / ``per`` rows more.  ``rows`` should be a written table.
    """
    counts = rows.groupBy(on).agg(F.count(F.lit(1)).alias("_n")).filter(F.col("_n") > max(per, total // COPIED))
    pieces = counts.select(on, F.expr(f"cast(_n div {per} + 1 as int)").alias("_pieces"))  # fewer than COPIED keys
    salted = rows.join(F.broadcast(pieces), on, "left").withColumn("_salt", F.pmod(F.xxhash64(*rows.columns), F.coalesce("_pieces", F.lit(1))).cast("int"))
    copies = values.join(F.broadcast(pieces), on, "left").withColumn("_salt", F.explode(F.sequence(F.lit(0), F.coalesce("_pieces", F.lit(1)) - 1)))
    return salted.drop("_pieces").join(copies.drop("_pieces"), [on, "_salt"]).drop("_salt")


def whole_groups(frames: Iterator[pd.DataFrame], keys: list[str], rows: int = 100_000) -> Iterator[tuple[pd.DataFrame, np.ndarray]]:
    """Frames that hold groups as wholes, with where each group begins and the end; the input is sorted by ``keys``.

    A frame holds about ``rows`` rows, or one group that has more.
    """
    held: list[pd.DataFrame] = []
    n = 0

    def cuts(frame: pd.DataFrame) -> np.ndarray:
        new = np.zeros(len(frame), bool)
        for k in keys:
            x = frame[k].to_numpy()
            new[1:] |= x[1:] != x[:-1]
        new[:1] = True
        return np.append(np.flatnonzero(new), len(frame))

    for frame in frames:
        held.append(frame)
        n += len(frame)
        if n < rows:
            continue
        joined = pd.concat(held, ignore_index=True)
        at = cuts(joined)
        if len(at) > 2:
            yield joined.iloc[: at[-2]], at[:-1]
        held = [joined.iloc[at[-2] :].reset_index(drop=True)]
        n = len(held[0])
    if n:
        joined = pd.concat(held, ignore_index=True)
        yield joined, cuts(joined)
