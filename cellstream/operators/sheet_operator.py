"""A sheet as an operator on batch or streaming DataFrames."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.formula import SheetError
from ..functions.library import Err
from ..plans import passes
from ..plans.lower import Lowering
from ..plans.semantics import SheetInstance
from ..plans.sheet import Agg, Const, InputCell, SheetIR, SheetSpec, Win, build_ir
from ..shipping import ship
from .enrich import asof_sliced
from .timeman import epochs, micros


@dataclass
class InputMap:
    """One input: its rows, the cells its columns fill, its key and time columns."""

    df: DataFrame
    cells: dict[str, str]
    time: str = "t"
    key: str | None = None


@dataclass
class SheetOperator:
    """Configuration of a sheet over named inputs.

    outputs: name to cell, or to (cell, type).  partition_by names the key column of the
    result; every input then needs a key of the same type, or none does.  strategy:
    ``auto``, ``delta``, ``frame`` (non-incremental) or ``fold`` (Python state per key).
    fire: ``tuple``, or ``punctuation`` with ``punct`` naming the input whose rows fire.
    On streams rows wait for ``slack`` (an interval) and late rows are left out, or come
    out flagged as ``late`` with ``with_late``, for a log of their own; a stream has no
    ``order`` beyond that of its micro-batches.  key_mode: ``carried`` (every input has
    the key), or ``current``: rows of an input without a key belong to the key of the most
    recent keyed row of any input, found by time slices of ``key_slice`` microseconds; rows
    before all keyed ones come out under a null key.  Batch only.
    """

    sheet: SheetSpec
    inputs: dict[str, InputMap]
    outputs: dict[str, object]
    partition_by: str | None = None
    strategy: str = "auto"
    fire: str = "tuple"
    punct: str | None = None
    channels: int | None = None
    order: bool = False
    with_ticks: bool = False
    slack: str | None = None
    with_late: bool = False
    key_mode: str = "carried"
    key_slice: int = 3_600_000_000
    _ir: SheetIR | None = field(default=None, repr=False)

    def __post_init__(self) -> None:
        self.outputs = {n: c if isinstance(c, tuple) else (c, None) for n, c in self.outputs.items()}
        if self.key_mode not in ("carried", "current"):
            raise SheetError(self.key_mode)
        if self.key_mode == "current":
            self.inputs = self._current_keys()
        self.resolve()

    def _current_keys(self) -> dict[str, InputMap]:
        """The inputs, with a key column found for those that have none."""
        keyed = [i for i in self.inputs.values() if i.key is not None]
        if self.partition_by is None or not keyed:
            raise SheetError("the current key needs a partitioned sheet and an input with a key")
        if any(i.df.isStreaming for i in self.inputs.values()):
            raise SheetError("the current key follows the order of all inputs, which a stream does not have")
        seen = [i.df.select(micros(i.df, i.time).alias("_at"), F.col(i.key).alias("_current")) for i in keyed]
        keys = reduce(DataFrame.unionByName, seen)

        def found(i: InputMap) -> InputMap:
            rows = asof_sliced(i.df.withColumn("_at", micros(i.df, i.time)), keys, ["_current"], self.key_slice, "_at")
            return InputMap(rows.drop("_at"), i.cells, i.time, "_current")

        return {n: i if i.key is not None else found(i) for n, i in self.inputs.items()}

    @classmethod
    def auto(cls, sheet: SheetSpec, df: DataFrame, outputs: list[str], time: str = "t", key: str | None = None) -> SheetOperator:
        """Columns fill the cells of their names."""
        reads = {r for c in build_ir(sheet, {}, None).nodes.values() for r in passes.all_reads(c)}
        cells = {c: c for c in df.columns if c in reads}
        return cls(sheet, {"input": InputMap(df, cells, time, key)}, {c: c for c in outputs}, key)

    def resolve(self) -> None:
        """Names and types of the mappings, before anything is compiled."""
        keyed = {n: i.key for n, i in self.inputs.items() if i.key is not None}
        if self.partition_by is not None and len(keyed) != len(self.inputs):
            raise SheetError("a partitioned sheet needs a key on every input")
        if self.partition_by is None and keyed:
            raise SheetError("an input has a key but the sheet is not partitioned")
        kinds = set()
        seen: set[str] = set()
        for name, i in self.inputs.items():
            for c in [*i.cells.values(), i.time, *([i.key] if i.key else [])]:
                if c not in i.df.columns:
                    raise SheetError(f"input {name} has no column {c}")
            if dup := seen.intersection(i.cells):
                raise SheetError(f"cell {sorted(dup)[0]} is fed twice")
            seen |= set(i.cells)
            if i.key:
                kinds.add(i.df.schema[i.key].dataType.simpleString())
        if len(kinds) > 1:
            raise SheetError(f"keys differ in type: {sorted(kinds)}")
        if self.fire not in ("tuple", "punctuation"):
            raise SheetError(self.fire)
        if self.fire == "punctuation" and self.punct not in self.inputs:
            raise SheetError(f"no input {self.punct} to fire the sheet")
        if self.order and any(i.df.isStreaming for i in self.inputs.values()):
            raise SheetError("a stream has no order beyond its micro-batches")

    @property
    def ir(self) -> SheetIR:
        if self._ir is None:
            inputs = {c: InputCell(n, a) for n, i in self.inputs.items() for c, a in i.cells.items()}
            ir = passes.eliminate_dead(passes.fold_constants(build_ir(self.sheet, inputs, [c for c, _ in self.outputs.values()])))
            self._ir = ir if self.strategy == "fold" or len(self.inputs) > 1 else passes.running_sums(ir)
        return self._ir

    @property
    def key(self) -> str:
        return self.partition_by or "_key"

    def log(self) -> DataFrame:
        """All inputs in one log (key, t, src, input columns); columns no live cell reads are left in the scan."""
        live = {c for c, n in self.ir.nodes.items() if isinstance(n, InputCell)}
        parts = []
        for name, i in self.inputs.items():
            own = [F.col(a).alias(f"{name}:{c}") for c, a in i.cells.items() if c in live]
            key = F.col(i.key).alias(self.key) if i.key else F.lit(0).alias(self.key)
            parts.append(i.df.select(key, micros(i.df, i.time).alias("t"), F.lit(name).alias("src"), *own))
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p, allowMissingColumns=True)
        return out.repartition(self.channels, self.key) if self.channels else out

    def needs_fold(self) -> bool:
        return bool(passes.feedback(self.ir)) or self.strategy == "fold"

    def searches(self) -> bool:
        """Whether time windows are searched (LARGE, SMALL, INDEX, MATCH, COUNTIF of a cell), which columns can only do by a list for every row."""
        nodes = self.ir.nodes.values()
        timed = [n for n in nodes if isinstance(n, Agg) and isinstance(self.ir.nodes[n.win], Win)]
        return any(n.kind in ("LARGE", "SMALL", "INDEX", "MATCH") or n.kind == "COUNTIF" and not isinstance(n.args[0], Const) for n in timed)

    def cells_table(self) -> DataFrame:
        """Values and ticks of all output cells on every row of the log."""
        log = self.punctuated() if self.fire == "punctuation" else self.log()
        if self.needs_fold():
            return self.fold(log)
        low = Lowering(self.ir, log, [self.key], self.strategy, single=len(self.inputs) == 1, order=list(self.inputs))
        df = low.run()
        values = [low.val(c).v.alias(f"v_{n}") for n, (c, _) in self.outputs.items()]
        if self.strategy == "auto" and self.searches():
            kinds = [f.dataType.simpleString() for f in df.select(*values).schema.fields]
            if set(kinds) <= {"int", "bigint", "double", "string", "boolean"}:
                return self.fold(log, kinds)  # the instance keeps an order-statistics tree and places of values: O(log W) a row
        return df.select(self.key, "t", "src", *values, *[low.tick(c).alias(f"t_{n}") for n, (c, _) in self.outputs.items()])

    def punctuated(self) -> DataFrame:
        """Inputs only set values until a punctuation row of the key fires: the last row of every input and epoch stays, at the firing time."""
        log = self.log()
        mark = F.col("src") == self.punct
        e = epochs(log, [self.key], mark)
        columns = [c for c in log.columns if c not in (self.key, "t", "src")]
        last = e.groupBy(self.key, "epoch", "src").agg(F.max("t").alias("t"), *[F.max_by(F.col(f"`{c}`"), "t").alias(c) for c in columns])
        fires = e.filter(mark).select(self.key, "epoch", F.col("t").alias("_fire"))
        held = last.join(fires, [self.key, "epoch"])
        # setters take effect just before the punctuation that follows them
        return held.select(self.key, F.when(F.col("src") == self.punct, F.col("_fire")).otherwise(F.col("t")).alias("t"), "src", *[F.col(f"`{c}`") for c in columns])

    def fold(self, log: DataFrame, kinds: list[str] | None = None) -> DataFrame:
        """Feedback and searched windows: rows stream through one instance a key, sorted within partitions; a task holds one instance."""
        ship(log.sparkSession)
        ir, key = self.ir, self.key
        cells = {n: {c: f"{n}:{c}" for c, x in ir.nodes.items() if isinstance(x, InputCell) and x.stream == n} for n in self.inputs}
        outputs = list(self.outputs.items())
        kinds = kinds or [kind or "double" for _, (_, kind) in outputs]
        schema = f"{key} {log.schema[key].dataType.simpleString()}, t long, src string, " + ", ".join([f"v_{n} {k}" for (n, _), k in zip(outputs, kinds, strict=True)] + [f"t_{n} boolean" for n, _ in outputs])
        convert = [_CONVERT.get(k, float) for k in kinds]
        whole = {f.name for f in log.schema.fields if isinstance(f.dataType, T.IntegralType)}

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            group, sheet = object(), None
            for frame in frames:
                columns = {c: frame[c].tolist() for c in frame.columns}
                rows = []
                for i, (g, t, src) in enumerate(zip(columns[key], columns["t"], columns["src"], strict=True)):
                    if g != group:
                        group, sheet = g, SheetInstance(ir)
                    sheet.set(src, {c: _plain(columns[a][i], a in whole) for c, a in cells[src].items()})
                    now = sheet.compute(t)
                    values = [sheet.values.get(c) for _, (c, _) in outputs]
                    values = [None if isinstance(v, Err) or v is None else f(v) for v, f in zip(values, convert, strict=True)]
                    rows.append((g, t, src, *values, *[c in now for _, (c, _) in outputs]))
                yield pd.DataFrame(rows, columns=[key, "t", "src", *[f"v_{n}" for n, _ in outputs], *[f"t_{n}" for n, _ in outputs]], dtype=object)

        return log.repartition(key).sortWithinPartitions(key, "t").mapInPandas(run, schema)

    def attach(self) -> DataFrame:
        """The result: key, t, outputs; a row for every tuple at which some output ticks."""
        if any(i.df.isStreaming for i in self.inputs.values()):
            from ..streaming.processor import attach_stream

            return attach_stream(self, self.slack, self.with_late)
        df = self.cells_table()
        ticks: Column = F.lit(False)
        for n in self.outputs:
            ticks = ticks | F.col(f"t_{n}")
        if self.fire == "punctuation":
            df = df.filter(F.col("src") == self.punct)
        else:
            df = df.filter(ticks)
        columns = [F.col(f"v_{n}").cast(kind).alias(n) if kind else F.col(f"v_{n}").alias(n) for n, (_, kind) in self.outputs.items()]
        flags = [F.col(f"t_{n}") for n in self.outputs] if self.with_ticks else []
        out = df.select(*([self.key] if self.partition_by else []), "t", *columns, *flags)
        return out.orderBy("t") if self.order else out

    def debug_view(self, value: object) -> DataFrame:
        """One key of the result; the filter reaches the scans, since all windows are by key."""
        return self.attach().filter(F.col(self.key) == F.lit(value))

    def explain_sheet(self) -> str:
        """Cells with their tick sets, and how the sheet is lowered."""
        ticks = passes.tick_sets(self.ir)
        lines = [f"{c}: {n}  ticks with {', '.join(sorted(ticks[c])) or 'nothing'}" for c, n in self.ir.nodes.items()]
        return "\n".join([*lines, f"lowering: {'fold' if self.needs_fold() else self.strategy}, {passes.count_expressions(self.ir)} expressions, at most {passes.state_bound(self.ir)} stored values"])

    def time_range(self, low: int, high: int, halo: int) -> DataFrame:
        """The result between two times from inputs that begin ``halo`` microseconds earlier; right if nothing older persists."""
        cut = {n: InputMap(i.df.filter((micros(i.df, i.time) > low - halo) & (micros(i.df, i.time) <= high)), i.cells, i.time, i.key) for n, i in self.inputs.items()}
        return SheetOperator(self.sheet, cut, self.outputs, self.partition_by, self.strategy).attach().filter((F.col("t") > low) & (F.col("t") <= high))


#: How values become those of a column type; others become doubles.
_CONVERT = {"string": lambda v: v, "boolean": lambda v: v, "bigint": int, "int": int}


def _plain(x: object, whole: bool) -> object:
    """Missing values of a pandas column as absent, whole numbers as such: a null makes floats of them."""
    return None if x is None or (isinstance(x, float) and x != x) else int(x) if whole else x


def run_pipeline(first: SheetOperator, *rest) -> DataFrame:
    """Chained sheets: each of ``rest`` makes an operator from the result before it."""
    df = first.attach()
    for make in rest:
        df = make(df).attach()
    return df



