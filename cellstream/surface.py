"""Sheets from SQL: results as views, and a table function that runs a sheet over any table."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import DoubleType, LongType, Row, StructField, StructType
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from .functions.library import Err
from .operators.sheet_operator import SheetOperator
from .plans.semantics import SheetInstance
from .plans.sheet import InputCell, SheetSpec, build_ir
from .shipping import ship


def as_view(op: SheetOperator, name: str) -> DataFrame:
    """The operator's result under a name that SQL can use."""
    df = op.attach()
    df.createOrReplaceTempView(name)
    return df


def sql(spark: SparkSession, text: str, **sheets: SheetOperator) -> DataFrame:
    """SQL over the named sheets and all tables and views of the session."""
    for name, op in sheets.items():
        as_view(op, name)
    return spark.sql(text)


class RunSheet:
    """``run_sheet(TABLE(x) PARTITION BY (key) ORDER BY (t), sheet, outputs)``.

    ``sheet`` is a JSON object of cells, ``outputs`` a JSON list of cells with numbers.
    Columns fill the cells of their names in capitals; column ``t`` is the time.  Rows of
    a partition stream through one instance in the order that the call asks for.
    """

    @staticmethod
    def analyze(table: AnalyzeArgument, sheet: AnalyzeArgument, outputs: AnalyzeArgument) -> AnalyzeResult:
        names = json.loads(outputs.value)
        columns = [f.name for f in table.dataType.fields]
        build_ir(SheetSpec.from_dict(json.loads(sheet.value)), {c.upper(): InputCell("input", c) for c in columns}, names)
        return AnalyzeResult(StructType([StructField("t", LongType()), *[StructField(n, DoubleType()) for n in names]]))

    def __init__(self):
        self.sheet = None

    def eval(self, row: Row, sheet: str, outputs: str) -> Iterator[tuple]:
        if self.sheet is None:
            self.outputs = json.loads(outputs)
            self.cells = {c.upper(): c for c in row.__fields__}
            self.sheet = SheetInstance(build_ir(SheetSpec.from_dict(json.loads(sheet)), {c: InputCell("input", a) for c, a in self.cells.items()}, self.outputs))
        self.sheet.set("input", {c: row[a] for c, a in self.cells.items()})
        now = self.sheet.compute(row["t"])
        if any(c in now for c in self.outputs):
            values = [self.sheet.values.get(c) for c in self.outputs]
            yield (row["t"], *[None if v is None or isinstance(v, (Err, str)) else float(v) for v in values])


def register(spark: SparkSession) -> None:
    """Makes ``run_sheet`` known to the session's SQL."""
    from pyspark.sql.functions import udtf

    ship(spark)
    spark.udtf.register("run_sheet", udtf(RunSheet))
