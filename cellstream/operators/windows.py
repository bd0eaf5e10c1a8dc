"""Sliding-window aggregates over keyed, timed rows, with incremental and plain strategies.

A window of width l holds the rows with times in (t - l, t].  ``delta`` keeps running
totals over a log in which every row enters at its time and leaves at its time plus the
width; ``probe`` asks questions of such a log; ``tree`` runs an order-statistics tree over
time slices with a halo; ``frame`` puts every window together from totals of two blocks of
time, without taking anything out, and so does ``collect`` for totals; ``anew`` works every
window out anew.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from collections.abc import Iterator
from itertools import groupby

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.formula import width_micros
from ..plans.semantics import OrderTree
from ..shipping import ship


def choose(agg: str, occupancy: float | None) -> str:
    """The strategy: recomputation is cheaper below about thirty rows a window."""
    if agg in ("large", "small", "median"):
        return "tree"
    if agg in ("min", "max"):
        return "frame"
    if occupancy is not None and occupancy < 30 and agg in ("sum", "count", "avg"):
        return "frame"
    return "probe" if agg in ("index", "match", "countif") else "delta"


def frame_of(key: list[str], width: int, t: str = "t"):
    return Window.partitionBy(*key).orderBy(t).rangeBetween(-(width - 1), 0)


def delta_log(df: DataFrame, width: int, t: str = "t") -> DataFrame:
    """Each row twice: at its time with o = 1, at its time plus the width with o = 0; evictions sort before insertions."""
    two = F.array(F.struct(F.col(t).alias("at"), F.lit(1).alias("o")), F.struct((F.col(t) + width).alias("at"), F.lit(0).alias("o")))
    return df.withColumn("_d", F.explode(two)).withColumns({"_at": F.col("_d.at"), "_o": F.col("_d.o")}).drop("_d")


def _running(key: list[str]):
    """Up to the row and all rows of its time, which lie in its window whatever their order."""
    return Window.partitionBy(*key).orderBy("_at", "_o").rangeBetween(Window.unboundedPreceding, 0)


def _signed(x: Column) -> Column:
    return F.when(F.col("_o") == 1, x).otherwise(-x)


def sliced(df: DataFrame, width: int, slice_us: int | None, t: str = "t") -> tuple[DataFrame, list[str]]:
    """Rows dealt into time slices, each with a halo of the width before it, so that one key fills many tasks.

    ``_own`` marks rows whose answer the slice gives.  A slice is at least as long as the
    width, so a row is copied once at most.
    """
    if slice_us is None:
        return df.withColumns({"_slice": F.lit(0).cast("long"), "_own": F.lit(True)}), []
    span = max(slice_us, width)
    here, there = F.expr(f"`{t}` div {span}L"), F.expr(f"(`{t}` + {width - 1}L) div {span}L")
    copies = F.when(here == there, F.array(F.struct(here.alias("s"), F.lit(True).alias("own")))).otherwise(F.array(F.struct(here.alias("s"), F.lit(True).alias("own")), F.struct(there.alias("s"), F.lit(False).alias("own"))))
    return df.withColumn("_c", F.explode(copies)).withColumns({"_slice": F.col("_c.s"), "_own": F.col("_c.own")}).drop("_c"), ["_slice"]


def in_blocks(df: DataFrame, aggs: dict[str, tuple[str, Column]], width: int, key: list[str], t: str = "t") -> DataFrame:
    """``df`` with windowed sums, minima or maxima ("sum", "min", "max" and the values), each put together from two parts.

    Time is cut into blocks as long as the window, so a window is the end of one block and
    the beginning of the next.  Every row stands in its own block and, at the time when it
    leaves windows, in the one after; running totals from both ends give the parts.  Null
    where a window holds no value.  A task has the rows of two blocks of a key.
    """
    block = (F.col(t) - F.pmod(F.col(t), F.lit(width))) / F.lit(width)
    block = block.cast("long")
    two = F.array(F.struct(F.col(t).alias("at"), F.lit(1).alias("o"), block.alias("b")), F.struct((F.col(t) + width).alias("at"), F.lit(0).alias("o"), (block + 1).alias("b")))
    names = {n: f"_x{i}" for i, n in enumerate(aggs)}
    rows = df.withColumns({names[n]: x for n, (_, x) in aggs.items()}).withColumn("_d", F.explode(two)).withColumns({"_at": F.col("_d.at"), "_o": F.col("_d.o"), "_b": F.col("_d.b")}).drop("_d")
    place = Window.partitionBy(*key, "_b")
    begun = place.orderBy("_at", "_o").rangeBetween(Window.unboundedPreceding, 0)
    ended = place.orderBy(F.desc("_at"), F.desc("_o")).rangeBetween(Window.unboundedPreceding, 0)  # what leaves at this very time comes after the row
    fn = {"sum": F.sum, "min": F.min, "max": F.max}
    parts = {}
    for over, o in ((begun, 1), (ended, 0)):
        parts[o] = {n: f"_p{o}{names[n]}" for n in aggs}
        rows = rows.withColumns({parts[o][n]: fn[kind](F.when(F.col("_o") == o, F.col(names[n]))).over(over) for n, (kind, _) in aggs.items()})
    rows = rows.filter("_o = 1")
    made = {}
    for n, (kind, _) in aggs.items():
        a, b = F.col(parts[1][n]), F.col(parts[0][n])
        whole = rows.schema[parts[1][n]].dataType
        made[n] = F.coalesce((a + b).cast(whole), a, b) if kind == "sum" else (F.least if kind == "min" else F.greatest)(a, b)
    return rows.select(*[F.col(f"`{c}`") for c in df.columns if c not in made], *[x.alias(n) for n, x in made.items()])


def _finish(df: DataFrame, columns: list[str]) -> DataFrame:
    return df.filter("_own").select(*columns)


def win_totals(df: DataFrame, totals: dict[str, Column], width: object, key: list[str], strategy: str = "delta", slice_us: int | None = None, t: str = "t") -> DataFrame:
    """``df`` with windowed sums of several expressions over one shared log."""
    w = width_micros(width)
    names = [*df.columns, *totals]
    if strategy in ("frame", "collect"):
        return in_blocks(df, {n: ("sum", x) for n, x in totals.items()}, w, key, t).select(*df.columns, *[F.coalesce(n, F.lit(0)).alias(n) for n in totals])
    rows, extra = sliced(df, w, slice_us, t)
    if strategy == "anew":
        return _finish(rows.withColumns({n: F.coalesce(F.sum(x).over(frame_of([*key, *extra], w, t)), F.lit(0)) for n, x in totals.items()}), names)
    log = delta_log(rows, w, t)
    run = _running([*key, *extra])
    return _finish(log.withColumns({n: F.coalesce(F.sum(_signed(x)).over(run), F.lit(0)) for n, x in totals.items()}).filter("_o = 1"), names)


def win_sum(df: DataFrame, src: str, width: object, key: list[str], out: str = "win_sum", strategy: str = "delta", slice_us: int | None = None, t: str = "t") -> DataFrame:
    return win_totals(df, {out: F.col(src)}, width, key, strategy, slice_us, t)


def win_count(df: DataFrame, src: str, width: object, key: list[str], out: str = "win_count", strategy: str = "delta", slice_us: int | None = None, t: str = "t") -> DataFrame:
    return win_totals(df, {out: F.col(src).isNotNull().cast("long")}, width, key, strategy, slice_us, t)


def win_avg(df: DataFrame, src: str, width: object, key: list[str], out: str = "win_avg", strategy: str = "delta", slice_us: int | None = None, t: str = "t") -> DataFrame:
    both = win_totals(df, {"_s": F.col(src), "_n": F.col(src).isNotNull().cast("long")}, width, key, strategy, slice_us, t)
    return both.withColumn(out, F.when(F.col("_n") > 0, F.col("_s").cast("double") / F.col("_n"))).drop("_s", "_n")


def win_moments(df: DataFrame, x: str, y: str, width: object, key: list[str], strategy: str = "delta", slice_us: int | None = None, t: str = "t") -> DataFrame:
    """Variance and standard deviation of y, slope and intercept of y on x, from five shared sums; inputs should be exact numbers."""
    a, b = F.col(x), F.col(y)
    sums = win_totals(df, {"_n": F.lit(1).cast("long"), "_x": a, "_y": b, "_xx": a * a, "_xy": a * b, "_yy": b * b}, width, key, strategy, slice_us, t)
    n, sx, sy, sxx, sxy, syy = (F.col(c).cast("double") for c in ("_n", "_x", "_y", "_xx", "_xy", "_yy"))
    var = F.when(n > 1, F.greatest(F.lit(0.0), (syy - sy * sy / n) / (n - 1)))
    low = n * sxx - sx * sx
    slope = F.when(low != 0, (n * sxy - sx * sy) / low)
    out = sums.withColumns({"win_var": var, "win_std": F.sqrt(var), "win_slope": slope, "win_intercept": F.when(low != 0, (sy - slope * sx) / n)})
    return out.drop("_n", "_x", "_y", "_xx", "_xy", "_yy")


def win_countif(df: DataFrame, src: str, width: object, key: list[str], value: object, out: str = "win_countif", strategy: str = "delta", slice_us: int | None = None, t: str = "t") -> DataFrame:
    """How many window values equal ``value``: a constant, or the name of a column for a question of each row."""
    if not isinstance(value, Column) and value not in df.columns:
        return win_totals(df, {out: F.col(src).eqNullSafe(F.lit(value)).cast("long")}, width, key, strategy, slice_us, t)
    ask = F.col(value) if isinstance(value, str) else value
    w = width_micros(width)
    rows, extra = sliced(df, w, slice_us, t)
    if strategy in ("frame", "collect"):
        over = frame_of([*key, *extra], w, t)
        return _finish(rows.withColumn("_ask", ask).withColumn("_w", F.collect_list(src).over(over)).withColumn(out, F.size(F.filter("_w", lambda x: x == F.col("_ask")))), [*df.columns, out])
    # rows by (key, value): insertions and evictions of the value, and the question after them
    three = F.array(
        F.struct(F.col(t).alias("at"), F.lit(1).alias("o"), F.col(src).alias("v"), F.lit(1).alias("w")),
        F.struct((F.col(t) + w).alias("at"), F.lit(0).alias("o"), F.col(src).alias("v"), F.lit(-1).alias("w")),
        F.struct(F.col(t).alias("at"), F.lit(2).alias("o"), ask.alias("v"), F.lit(0).alias("w")),
    )
    log = rows.withColumn("_d", F.explode(three)).withColumns({"_at": F.col("_d.at"), "_o": F.col("_d.o"), "_v": F.col("_d.v"), "_w": F.col("_d.w")})
    live = F.sum("_w").over(_running([*key, *extra, "_v"]))
    return _finish(log.withColumn(out, F.when(F.col("_v").isNotNull(), live).otherwise(0)).filter("_o = 2"), [*df.columns, out])


def _numbered(df: DataFrame, width: int, key: list[str], t: str) -> DataFrame:
    """``df`` with _seq (arrival number in the key), _top (that of the last row of its time) and _ev (rows that have left the window at this row)."""
    log = delta_log(df, width, t)
    run, one = _running(key), Window.partitionBy(*key).orderBy("_at", "_o").rowsBetween(Window.unboundedPreceding, 0)
    return log.withColumns({"_seq": F.sum(F.col("_o")).over(one), "_top": F.sum(F.col("_o")).over(run), "_ev": F.sum(1 - F.col("_o")).over(run)}).filter("_o = 1").drop("_at", "_o")


def win_index(df: DataFrame, src: str, width: object, key: list[str], i: int, out: str = "win_index", strategy: str = "probe", t: str = "t") -> DataFrame:
    """The i-th oldest value of the window, counted from the newest if i is negative; null if there is none."""
    w = width_micros(width)
    if strategy in ("frame", "collect"):
        held = F.collect_list(F.struct(t, src)).over(frame_of(key, w, t))
        items = F.transform(F.array_sort(held), lambda s: s[src])
        return df.withColumn(out, F.get(items, F.lit(i - 1) if i > 0 else F.size(items) + i))
    seq = _numbered(df, w, key, t)
    want = F.col("_ev") + i if i > 0 else F.col("_top") + 1 + i
    asked = seq.withColumn("_want", F.when((want > F.col("_ev")) & (want <= F.col("_top")), want))
    held = seq.select(*[F.col(k).alias(f"_k{n}") for n, k in enumerate(key)], F.col("_seq").alias("_at"), F.col(src).alias(out))
    on = [F.col(k) == F.col(f"_k{n}") for n, k in enumerate(key)] + [F.col("_want") == F.col("_at")]
    return asked.join(held, on, "left").select(*df.columns, out)


def win_match(df: DataFrame, src: str, width: object, key: list[str], value: str, out: str = "win_match", strategy: str = "probe", t: str = "t") -> DataFrame:
    """Place (1 = oldest) of the oldest window value equal to column ``value``; null if there is none."""
    w = width_micros(width)
    if strategy in ("frame", "collect"):
        held = F.collect_list(F.struct(t, src)).over(frame_of(key, w, t))
        at = F.array_position(F.transform(F.array_sort(held), lambda s: s[src]), F.col(value))
        return df.withColumn("_w", at).withColumn(out, F.when(F.col("_w") > 0, F.col("_w"))).drop("_w")
    seq = _numbered(df, w, key, t)
    three = F.array(
        F.struct(F.col(t).alias("at"), F.lit(1).alias("o"), F.col(src).alias("v")),
        F.struct((F.col(t) + w).alias("at"), F.lit(0).alias("o"), F.col(src).alias("v")),
        F.struct(F.col(t).alias("at"), F.lit(2).alias("o"), F.col(value).alias("v")),
    )
    log = seq.withColumn("_d", F.explode(three)).withColumns({"_at": F.col("_d.at"), "_o": F.col("_d.o"), "_v": F.col("_d.v")})
    run = Window.partitionBy(*key, "_v").orderBy("_at", "_o").rowsBetween(Window.unboundedPreceding, 0)  # copies are told apart by number
    log = log.withColumns({"_in": F.sum((F.col("_o") == 1).cast("long")).over(run), "_gone": F.sum((F.col("_o") == 0).cast("long")).over(run)})
    asked = log.filter("_o = 2").withColumn("_nth", F.when((F.col("_in") > F.col("_gone")) & F.col("_v").isNotNull(), F.col("_gone") + 1))
    copies = log.filter("_o = 1").select(*[F.col(k).alias(f"_k{n}") for n, k in enumerate(key)], F.col("_v").alias("_cv"), F.col("_in").alias("_cn"), F.col("_seq").alias("_cseq"))
    on = [F.col(k) == F.col(f"_k{n}") for n, k in enumerate(key)] + [F.col("_v") == F.col("_cv"), F.col("_nth") == F.col("_cn")]
    return asked.join(copies, on, "left").withColumn(out, F.col("_cseq") - F.col("_ev")).select(*df.columns, out)


class SortedList:
    """The window's values as one sorted list, which rows enter and leave."""

    def __init__(self) -> None:
        self.items: list = []

    def __len__(self) -> int:
        return len(self.items)

    def insert(self, x: object) -> None:
        insort(self.items, x)

    def remove(self, x: object) -> None:
        del self.items[bisect_left(self.items, x)]

    def kth(self, i: int) -> object:
        return self.items[i - 1]


def win_order(df: DataFrame, src: str, width: object, key: list[str], k: int | str = 1, largest: bool = True, out: str = "win_large", strategy: str = "tree", slice_us: int | None = None, t: str = "t") -> DataFrame:
    """The k-th largest (or least) value of the window, or its median (k = "median"); null out of range.

    ``tree`` streams rows that are sorted within partitions by key, slice and time
    through an order-statistics tree (``collect``: a sorted list); a task holds one window
    and the rows of one time, not a group.
    """
    w = width_micros(width)
    if strategy == "frame":
        held = F.sort_array(F.collect_list(src).over(frame_of(key, w, t)), not largest)
        return df.withColumn(out, F.median(src).over(frame_of(key, w, t)) if k == "median" else F.get(held, F.lit(int(k) - 1)))
    ship(df.sparkSession)
    rows, extra = sliced(df, w, slice_us or 4 * w, t)
    place = [*key, *extra]
    kind = "double" if k == "median" else df.schema[src].dataType.simpleString()
    schema = T.StructType([*rows.schema.fields, T.StructField(out, T._parse_datatype_string(kind))])
    make = SortedList if strategy == "collect" else OrderTree

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        group, held, queue, head = object(), None, [], 0

        def answered(frame: pd.DataFrame) -> pd.DataFrame:
            nonlocal group, held, queue, head
            found = []
            rows = zip(zip(*[frame[c] for c in place], strict=True), frame[t], frame[src], strict=True)
            for (g, now), peers in groupby(rows, key=lambda r: r[:2]):
                if g != group:
                    group, held, queue, head = g, make(), [], 0
                while head < len(queue) and queue[head][0] <= now - w:
                    if queue[head][1] is not None:
                        held.remove(queue[head][1])
                    head += 1
                if head > 4096:
                    queue, head = queue[head:], 0
                values = [None if pd.isna(x) else x for _, _, x in peers]
                for x in values:
                    queue.append((now, x))
                    if x is not None:
                        held.insert(x)
                n = len(held)
                if k == "median":
                    got = (float(held.kth((n + 1) // 2)) + float(held.kth(n // 2 + 1))) / 2 if n else None
                else:
                    got = held.kth(n - k + 1 if largest else k) if 1 <= k <= n else None
                found += [got] * len(values)
            frame = frame.copy()
            frame[out] = pd.Series(found, index=frame.index, dtype=object)
            return frame

        rest = None  # rows of the last time: more of them may follow
        for frame in frames:
            if rest is not None:
                mixed = {c: object for c in frame.columns if frame[c].dtype != rest[c].dtype}  # nulls make floats of whole numbers
                frame = pd.concat([rest.astype(mixed), frame.astype(mixed)], ignore_index=True)
            if not len(frame):
                continue
            last = frame.iloc[-1]
            cut = len(frame) - 1
            while cut and all(frame[c].iat[cut - 1] == last[c] or frame[c].iat[cut - 1] is last[c] for c in (*place, t)):
                cut -= 1
            rest = frame.iloc[cut:]
            if cut:
                yield answered(frame.iloc[:cut])
        if rest is not None:
            yield answered(rest)

    sorted_rows = rows.repartition(*[F.col(c) for c in place]).sortWithinPartitions(*place, t)
    return _finish(sorted_rows.mapInPandas(run, schema), [*df.columns, out])


def win_large(df: DataFrame, src: str, width: object, key: list[str], k: int, out: str = "win_large", strategy: str = "tree", slice_us: int | None = None, t: str = "t") -> DataFrame:
    return win_order(df, src, width, key, k, True, out, strategy, slice_us, t)


def win_extreme(df: DataFrame, src: str, width: object, key: list[str], largest: bool, out: str, slice_us: int | None = None, t: str = "t") -> DataFrame:
    """Minimum or maximum from blocks of the window's length, which keep a single key parallel; ``slice_us`` is not needed."""
    return in_blocks(df, {out: ("max" if largest else "min", F.col(src))}, width_micros(width), key, t).select(*df.columns, out)


def istream(df: DataFrame, src: str, width: object, key: list[str], out: str = "is_new", t: str = "t") -> DataFrame:
    """Whether the newest value occurs once in its window: the last equal one is at least the width old."""
    w = width_micros(width)
    before = F.lag(t).over(Window.partitionBy(*key, src).orderBy(t))
    return df.withColumn(out, before.isNull() | (F.col(t) - before >= w))


def rows_agg(df: DataFrame, fn, src: str, n: int, key: list[str], out: str, t: str = "t") -> DataFrame:
    """An aggregate over the last n rows of the key."""
    return df.withColumn(out, fn(src).over(Window.partitionBy(*key).orderBy(t).rowsBetween(-(n - 1), 0)))


def current(df: DataFrame, src: str, tick: Column, key: list[str], out: str, t: str = "t") -> DataFrame:
    """The value at the last tick: what persists."""
    return df.withColumn(out, F.last(F.when(tick, F.struct(F.col(src).alias("v"))), True).over(Window.partitionBy(*key).orderBy(t).rowsBetween(Window.unboundedPreceding, 0))["v"])


def pre(df: DataFrame, src: str, clock: Column, default: object, key: list[str], out: str, t: str = "t") -> DataFrame:
    """On rows where ``clock`` holds, the value of ``src`` at the previous such row, or the default; persists between them."""
    before = F.lag(src).over(Window.partitionBy(*key, clock).orderBy(t))
    made = df.withColumn("_pre", F.when(clock, F.struct(F.coalesce(before, F.lit(default)).alias("v"))))
    return made.withColumn(out, F.last("_pre", True).over(Window.partitionBy(*key).orderBy(t).rowsBetween(Window.unboundedPreceding, 0))["v"]).drop("_pre")


def select_when(df: DataFrame, src: str, cond: Column, key: list[str], out: str, t: str = "t") -> DataFrame:
    """Rows on which the condition holds and ``src`` is there, with its value."""
    return df.filter(F.coalesce(cond, F.lit(False)) & F.col(src).isNotNull()).withColumn(out, F.col(src))
