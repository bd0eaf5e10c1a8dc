"""Cost measures of sheets, plans and runs."""

from __future__ import annotations

import math
import re
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame

from .operators.sheet_operator import SheetOperator
from .plans import passes
from .plans.semantics import SheetInstance
from .plans.sheet import Const, RowsWin, Win
from .sources.files import noop


def cells(op: SheetOperator) -> int:
    """Cells that encode the computation: inputs, formulas and constants of the sheet."""
    return len(op.sheet.cells) + sum(len(i.cells) for i in op.inputs.values())


def windows(op: SheetOperator) -> str:
    """Number and size of the windows, in seconds or rows."""
    sizes: dict[str, int] = {}
    for n in op.ir.nodes.values():
        if isinstance(n, (Win, RowsWin)):
            size = f"{n.width / 1e6:g}s" if isinstance(n, Win) else f"{n.rows} rows"
            sizes[size] = sizes.get(size, 0) + 1
    return " & ".join(f"{n}x{s}" for s, n in sizes.items()) or "-"


def measures(op: SheetOperator) -> tuple[int, int, str, str, int]:
    return cells(op), passes.count_expressions(op.ir), windows(op), op.partition_by or "-", passes.state_bound(op.ir)


def state_actual(instance: SheetInstance) -> int:
    """Values an instance holds now, windows and constants left out."""
    return instance.stored()


def live_constants(op: SheetOperator) -> int:
    return sum(isinstance(n, Const) for n in op.ir.nodes.values())


def plan(df: DataFrame) -> dict[str, int]:
    """Exchanges, sorts and windows of the plan that Spark would run."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {k: len(re.findall(rf"\b{k}\b", text)) for k in ("Exchange", "Sort", "Window", "BroadcastExchange", "MapInPandas")}


def seconds(make: Callable[[], DataFrame], reps: int = 5, warm: int = 1) -> list[float]:
    """Wall seconds of whole runs, scans included, results thrown away."""
    out = []
    for i in range(warm + reps):
        begun = time.perf_counter()
        noop(make())
        if i >= warm:
            out.append(time.perf_counter() - begun)
    return out


def throughput(make: Callable[[], DataFrame], rows: int, reps: int = 5) -> float:
    """Thousand input tuples a second, mean of the runs."""
    return statistics.fmean(rows / s / 1e3 for s in seconds(make, reps))


def geomean(values: list[float]) -> float:
    return math.exp(statistics.fmean(map(math.log, values)))
