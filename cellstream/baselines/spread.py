"""Older ways to write the same sheet: a fixed grid for one symbol, and one sheet for each symbol by hand."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.sheet_operator import InputMap, SheetOperator
from ..workloads.sheets import vwap_grid


def grid(trades: DataFrame, sym: object, rows: int = 8) -> DataFrame:
    return vwap_grid(trades, rows, sym)


def sheet_per_key(op: SheetOperator, keys: list[object]) -> DataFrame:
    """A copy of the sheet for every listed key, each with its own filter and scan: the plan grows with the keys."""
    parts = []
    for k in keys:
        inputs = {n: InputMap(i.df.filter(F.col(i.key) == F.lit(k)), i.cells, i.time, i.key) for n, i in op.inputs.items()}
        parts.append(SheetOperator(op.sheet, inputs, op.outputs, op.partition_by, op.strategy).attach())
    return reduce(DataFrame.unionByName, parts)


def tagged(column: str, kind: str) -> Column:
    """A value as a tagged union, as dynamic typing holds it: for measuring what static types save."""
    return F.struct(F.lit(kind).alias("tag"), (F.col(column).cast("double") if kind == "num" else F.lit(None).cast("double")).alias("num"), (F.col(column).cast("string") if kind == "str" else F.lit(None).cast("string")).alias("str"))


def union_sum(rows: DataFrame, columns: list[str], out: str) -> DataFrame:
    """The sum of tagged cells with dispatch on every tag: the dynamically typed form of a scalar formula."""
    total = F.lit(0.0)
    for c in columns:
        cell = tagged(c, "num")
        total = total + F.when(cell["tag"] == "num", F.coalesce(cell["num"], F.lit(0.0))).otherwise(F.coalesce(cell["str"].try_cast("double"), F.lit(0.0)))
    return rows.withColumn(out, total)
