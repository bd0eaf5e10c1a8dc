"""Recurrences through previous values, in parallel where their form allows it."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..shipping import ship


def running_sum(df: DataFrame, step: Column, key: list[str], out: str, init: object = 0, t: str = "t") -> DataFrame:
    """x = previous x + step."""
    return df.withColumn(out, F.sum(step).over(Window.partitionBy(*key).orderBy(t).rowsBetween(Window.unboundedPreceding, 0)) + F.lit(init))


def _runs(df: DataFrame, group: list[str], columns: list[str], out: str, start: Callable, step: Callable) -> DataFrame:
    """``df``, sorted by group within its partitions, with a double column that a loop over the rows gives; other columns pass untouched.

    ``start`` (values of the row) gives the state before a group's first row, ``step``
    (state, values of the row) the next one.
    """
    ship(df.sparkSession)
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)

    def run(parts):
        import pyarrow as pa

        now, state = object(), None
        for part in parts:
            names = part.schema.names
            groups = zip(*(part.column(names.index(c)).to_pylist() for c in group), strict=True)
            found = []
            for own, *row in zip(groups, *(part.column(names.index(c)).to_pylist() for c in columns), strict=True):
                if own != now:
                    now, state = own, start(*row)
                state = step(state, *row)
                found.append(state)
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array(found, pa.float64())], names=[*names, out])

    return df.mapInArrow(run, f"{fields}, `{out}` double")


def slice_maps(df: DataFrame, a: str, b: str, group: list[str], t: str) -> DataFrame:
    """Rows (group, _a, _b): the composition of a group's maps x -> a x + b in time order; ``df`` is sorted within its partitions."""
    kinds = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in group)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        now, slope, offset, rows = None, 1.0, 0.0, []
        for f in frames:
            for own, x, y in zip(zip(*(f[c] for c in group), strict=True), f[a], f[b], strict=True):
                if own != now:
                    if now is not None:
                        rows.append((*now, slope, offset))
                    now, slope, offset = own, 1.0, 0.0
                slope, offset = x * slope, x * offset + y
            yield pd.DataFrame(rows, columns=[*group, "_a", "_b"])
            rows = []
        if now is not None:
            yield pd.DataFrame([(*now, slope, offset)], columns=[*group, "_a", "_b"])

    return df.select(*group, F.col(a).cast("double").alias(a), F.col(b).cast("double").alias(b)).mapInPandas(run, f"{kinds}, _a double, _b double")


def affine_scan(df: DataFrame, a: str, b: str, x0: float, key: list[str], out: str, slice_us: int, t: str = "t") -> DataFrame:
    """x = a * previous x + b with a and b independent of x; keys, a and b without nulls.

    Slices of time are composed by themselves, the compositions of a key's slices are
    applied in order (one row a slice), and each slice runs on from its start value: two
    linear passes over the rows, in as many tasks as there are slices, and one over the slices.
    """
    ship(df.sparkSession)
    group = [*key, "_s"]
    rows = df.withColumn("_s", F.expr(f"`{t}` div {slice_us}L"))
    maps = slice_maps(rows.repartition(*group).sortWithinPartitions(*group, t), a, b, group, t)
    ends = _runs(maps.repartition(*[F.col(k) for k in key]).sortWithinPartitions(*group), key, ["_a", "_b"], "_end", lambda *_: float(x0), lambda x, m, c: m * x + c)
    begun = F.coalesce(F.lag("_end").over(Window.partitionBy(*key).orderBy("_s")), F.lit(float(x0)))
    starts = ends.select(*group, begun.alias("_x0"))
    ordered = rows.withColumns({"_pa": F.col(a).cast("double"), "_pb": F.col(b).cast("double")}).join(starts, group).repartition(*group).sortWithinPartitions(*group, t)
    run = _runs(ordered, group, ["_x0", "_pa", "_pb"], out, lambda begin, *_: begin, lambda x, _, m, c: m * x + c)
    return run.select(*df.columns, out)


def affine_stream(df: DataFrame, a: str, b: str, x0: float, key: list[str], out: str, t: str = "t") -> DataFrame:
    """The same recurrence, streamed over rows sorted within partitions: linear work, sequential in a key."""
    return fold(df, lambda x, row: row[a] * x + row[b], float(x0), out, "double", key, t)


def fold(df: DataFrame, step: Callable, init: object, out: str, kind: str, key: list[str], t: str = "t") -> DataFrame:
    """General recurrence: state = step(state, row) by key in time order; a task holds one state, not a group."""
    ship(df.sparkSession)
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        group, state = object(), init
        for frame in frames:
            found = []
            for row in frame.to_dict("records"):
                g = tuple(row[k] for k in key)
                if g != group:
                    group, state = g, init
                state = step(state, row)
                found.append(state)
            frame[out] = pd.Series(found, index=frame.index, dtype=object)
            yield frame

    ordered = df.repartition(*[F.col(k) for k in key]).sortWithinPartitions(*key, t)
    return ordered.mapInPandas(run, f"{fields}, `{out}` {kind}")


def kalman_scan(df: DataFrame, q: float, r: float, key: list[str], z: str = "z", t: str = "t") -> DataFrame:
    """The scalar filter without feedback state: gains depend on the row number alone, and the estimate is affine given them.

    Gains converge; a table of them up to the number of rows at which they stand still is
    a small join, and every later row takes the last.
    """
    p, table = 1.0, []
    while not table or (abs(table[-1][2] - table[-2][2]) > 1e-16 if len(table) > 1 else True):
        pn = p + q
        gain = pn / (pn + r)
        p = (1 - gain) * pn
        table.append((len(table) + 1, gain, p))
    spark = df.sparkSession
    gains = spark.createDataFrame(pd.DataFrame(table, columns=["_n", "gain", "p"]), "_n long, gain double, p double")
    numbered = df.withColumn("_n", F.least(F.row_number().over(Window.partitionBy(*key).orderBy(t)).cast("long"), F.lit(len(table))))
    withs = numbered.join(F.broadcast(gains), "_n").withColumns({"_a": 1 - F.col("gain"), "_b": F.col("gain") * F.col(z)}).drop("_n")
    return affine_scan(withs, "_a", "_b", 0.0, key, "x", 5 * 86_400_000_000, t).drop("_a", "_b")
