"""Sheets on streams: one stateful instance for each key.

Within a micro-batch the rows of a key are taken in time order, those of one time in the
order of the inputs and their values, and all of them lie in each other's time windows.  A
row that is older than what its key has already seen is late: it is not computed but comes
out flagged.  A row of the very last time that comes in a later micro-batch is computed
after those that are out already.
With ``slack`` rows wait in state until the watermark has passed them.  If punctuation
fires the sheet, the last row of every other input waits in state for the next one.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from itertools import groupby

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.library import Err
from ..plans.semantics import SheetInstance
from ..plans.sheet import InputCell
from ..shipping import ship


def attach_stream(op, slack: str | None = None, with_late: bool = False) -> DataFrame:
    """The streaming result (key, t, outputs); with ``with_late`` late rows come out too, with ``late`` set and no outputs."""
    ir, key, outputs = op.ir, op.key, list(op.outputs.items())
    log = op.log()
    ship(log.sparkSession)
    cells = {n: {c: f"{n}:{c}" for c, x in ir.nodes.items() if isinstance(x, InputCell) and x.stream == n} for n in op.inputs}
    rank, wanted = {n: i for i, n in enumerate(op.inputs)}, [c for _, (c, _) in outputs]
    kinds = [kind or "double" for _, (_, kind) in outputs]
    numeric = [k not in ("string", "boolean") for k in kinds]
    key_type = log.schema[key].dataType.simpleString()
    flags = [f"t_{n}" for n, _ in outputs] if op.with_ticks else []
    schema = f"{key} {key_type}, t long, late boolean, " + ", ".join([f"{n} {k}" for (n, _), k in zip(outputs, kinds, strict=True)] + [f"{f} boolean" for f in flags])
    punct = op.punct if op.fire == "punctuation" else None
    waits = slack is not None
    if waits:
        log = log.withColumn("_at", F.timestamp_micros("t")).withWatermark("_at", slack)

    def run(group: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        sheet, last, held, waiting = pickle.loads(state.get[0]) if state.exists else (SheetInstance(ir), None, [], {})
        for frame in frames:
            held += [tuple(r) for r in frame[["t", "src", *columns]].itertuples(index=False)]
        level = state.getCurrentWatermarkMs() * 1000 if waits else None
        ready = sorted((r for r in held if level is None or r[0] <= level), key=lambda r: (r[0], rank[r[1]]))
        held = [r for r in held if level is not None and r[0] > level]
        rows = []

        def own(src: str, values: list) -> dict[str, object]:
            by = dict(zip(columns, values, strict=True))
            return {c: None if pd.isna(by[a]) else int(by[a]) if a in whole else by[a] for c, a in cells[src].items()}

        def fired(t: int, peers: list[tuple]) -> list[tuple[list, set[str]]]:
            """Outputs and ticks of the rows of one time that fire the sheet."""
            nonlocal waiting
            if len(peers) > 1:
                peers = sorted(peers, key=lambda r: (rank[r[1]], [(False, 0) if x is None or x != x else (True, x) for x in r[2:]]))
            if punct is None:
                return sheet.compute_peers(t, [(src, own(src, values)) for _, src, *values in peers], wanted)
            out = []
            for _, src, *values in peers:
                if src != punct:
                    waiting[src] = t, values
                    continue
                for name, (at, before) in sorted(waiting.items(), key=lambda w: w[1][0]):
                    sheet.compute_peers(at, [(name, own(name, before))], wanted)
                waiting = {}
                out += sheet.compute_peers(t, [(src, own(src, values))], wanted)
            return out

        for t, peers in groupby(ready, key=lambda r: r[0]):
            if last is not None and t < last:
                rows += [(*group, t, True, *[None] * (len(outputs) + len(flags))) for _ in peers]
                continue
            last = t
            for got, now in fired(t, list(peers)):
                if punct is None and not any(c in now for c in wanted):
                    continue
                ticks = [c in now for c in wanted] if flags else []
                rows.append((*group, t, False, *[None if v is None or isinstance(v, Err) else float(v) if num else v for v, num in zip(got, numeric, strict=True)], *ticks))
        state.update((pickle.dumps((sheet, last, held, waiting)),))
        if waits and held:
            state.setTimeoutTimestamp(max(int(min(r[0] for r in held) / 1000) + 1, state.getCurrentWatermarkMs() + 1))
        for i in range(0, max(1, len(rows)), 100_000):
            yield pd.DataFrame(rows[i : i + 100_000], columns=[key, "t", "late", *[n for n, _ in outputs], *flags])

    whole = {f.name for f in log.schema.fields if isinstance(f.dataType, T.IntegralType)}  # pandas makes floats of those with nulls
    columns = [c for c in log.columns if c not in (key, "t", "src", "_at")]
    timeout = GroupStateTimeout.EventTimeTimeout if waits else GroupStateTimeout.NoTimeout
    out = log.groupBy(key).applyInPandasWithState(run, schema, "state binary", "append", timeout)
    typed = out.select(*([key] if op.partition_by else []), "t", *(["late"] if with_late else []), *[n for n, _ in outputs], *flags, *([] if with_late else ["late"]))
    return typed if with_late else typed.filter("not late").drop("late")


def run_stream(df: DataFrame, name: str, checkpoint: str):
    """Everything there is so far, into a memory table."""
    query = df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return df.sparkSession.table(name)


def run_files(df: DataFrame, path: str, checkpoint: str, late_path: str | None = None):
    """Everything there is so far, as Parquet; rows flagged late go to a log of their own."""

    def write(batch: DataFrame, epoch: int) -> None:
        if late_path is None:
            batch.write.mode("append").parquet(path)
            return
        batch.filter("not late").drop("late").write.mode("append").parquet(path)
        batch.filter("late").write.mode("append").parquet(late_path)

    query = df.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query
