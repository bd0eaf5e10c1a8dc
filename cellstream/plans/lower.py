"""Batch lowering: a sheet over the unified log of its inputs becomes DataFrame layers.

All cells of a dependency level go into one projection.  Persistence is ``last`` over the
growing frame of the key, windows are a signed-delta log with cumulative sums or a range
frame, PRE is ``lag`` over the rows at which its clock ticks.  Every layer clusters by the
same key, so the plan has one hash exchange, and one range exchange if order is asked for.
"""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.formula import Const, Ref, SheetError
from ..functions.library import DIV0, NA, NUM, REF, REGISTRY, Val
from ..operators.windows import in_blocks
from .sheet import Agg, Apply, InputCell, Pre, RowsWin, Running, Select, SheetIR, Win, deps, refs

#: Aggregates that the delta log supports: those with an inverse.
INVERTIBLE = {"SUM", "COUNT", "AVERAGE"}


def kind_of(t: T.DataType) -> str:
    if isinstance(t, T.NumericType):
        return "num"
    return "bool" if isinstance(t, T.BooleanType) else "str"


def literal(x: object) -> Val:
    if x is None:
        return Val(F.lit(None).cast("double"), "num")
    if isinstance(x, bool):
        return Val(F.lit(x), "bool")
    if isinstance(x, (int, float, Decimal)):
        return Val(F.lit(x), "num")
    return Val(F.lit(str(x)), "str")


class Lowering:
    """Columns of the cells over one log: ``c`` value, ``c__t`` tick, ``c__e`` error where the cell can fail.

    Rows of several inputs are numbered by key (``_n``): at one time in the order of the
    inputs, then of their values, so that every layer takes rows of a time in the same order.
    """

    def __init__(self, ir: SheetIR, log: DataFrame, key: list[str], strategy: str = "auto", single: bool = True, order: list[str] | None = None):
        self.ir, self.df, self.key, self.strategy = ir, log, key, strategy
        self.streams = sorted({n.stream for n in ir.nodes.values() if isinstance(n, InputCell)})
        self.kinds: dict[str, str] = {}
        self.fails: set[str] = set()
        self.single = single and len(self.streams) == 1
        self.order, self.ranks = ["t"] if self.single else ["t", "_n"], order or self.streams
        self.grow = Window.partitionBy(*key).orderBy(*self.order).rowsBetween(Window.unboundedPreceding, 0)
        self.place = {c: f"c{i}" for i, c in enumerate(ir.nodes)}  # cells of any name, beside any other column
        self.steady: dict[str, bool] = {}

    def val(self, cell: str) -> Val:
        node = self.ir.nodes[cell]
        if isinstance(node, Const):
            return literal(node.value)
        return Val(F.col(self.place[cell]), self.kinds[cell], F.col(self.place[cell] + "__e") if cell in self.fails else None)

    def tick(self, cell: str) -> Column:
        return F.lit(False) if isinstance(self.ir.nodes[cell], Const) else F.col(self.place[cell] + "__t")

    def always(self, cell: str) -> bool:
        """Whether the cell ticks at every row of the log, so that nothing of it has to persist."""
        if cell not in self.steady:
            self.steady[cell] = False  # a cycle proves nothing
            n = self.ir.nodes[cell]
            match n:
                case InputCell() | Running():
                    held = True
                case Apply():
                    held = any(self.always(r) for r in deps(n))
                case Win():
                    held = n.trigger is None or self.always(n.trigger)
                case RowsWin():
                    held = self.always(n.src)
                case Agg():
                    held = self.always(n.win) or any(self.always(r) for a in n.args for r in refs(a))
                case Pre():
                    held = self.always(n.clock)
                case _:
                    held = False
            self.steady[cell] = self.single and held
        return self.steady[cell]

    def any_tick(self, cells: list[str]) -> Column:
        out = F.lit(False)
        for c in dict.fromkeys(cells):
            if not isinstance(self.ir.nodes[c], Const):
                out = out | self.tick(c)
        return out

    def expr(self, e: object) -> Val:
        if isinstance(e, Const):
            return literal(e.value)
        if isinstance(e, Ref):
            return self.val(e.name)
        return REGISTRY[e.fn].spark(*[self.expr(a) for a in e.args])

    def add(self, cell: str, value: Val, tick: Column) -> dict[str, Column]:
        """Columns of a cell; ``value`` counts where it ticks or where its arguments persist."""
        name = self.place[cell]
        out = {name: value.clean(), f"{name}__t": tick}
        self.kinds[cell] = value.kind
        if value.err is not None:
            self.fails.add(cell)
            out[f"{name}__e"] = value.err
        return out

    def put(self, columns: dict[str, Column]) -> None:
        if columns:
            self.df = self.df.withColumns(columns)

    def run(self) -> DataFrame:
        level = {}
        for c, n in self.ir.nodes.items():
            level[c] = 1 + max((level[d] for d in deps(n)), default=-1)
            if isinstance(n, Pre):
                level[c] = max(level[c], 1 + level.get(n.src, 0))
        self.gather(level)
        self.inputs()
        for k in sorted(set(level.values())):
            cells = {c: n for c, n in self.ir.nodes.items() if level[c] == k}
            columns: dict[str, Column] = {}
            for c, n in cells.items():
                if isinstance(n, Apply):
                    got = self.expr(n.expr)
                    reads = [r for r in deps(n) if not isinstance(self.ir.nodes[r], Const)]
                    columns |= self.add(c, self.after_start(got, reads), self.any_tick(reads))
                elif isinstance(n, Running):
                    step = self.expr(n.step)
                    total = F.sum(F.coalesce(step.v, F.lit(0))).over(self.grow) + F.lit(n.init)
                    columns |= self.add(c, Val(total, "num"), F.lit(True))
                elif isinstance(n, Win):
                    columns[self.place[c] + "__t"] = F.lit(True) if n.trigger is None else self.tick(n.trigger)
                elif isinstance(n, RowsWin):
                    columns[self.place[c] + "__t"] = self.tick(n.src)
                elif isinstance(n, Select):
                    src, cond = self.val(n.src), self.val(n.cond)
                    there = src.v.isNotNull() if src.err is None else (src.v.isNotNull() | src.err.isNotNull())
                    if cond.kind != "bool":
                        raise SheetError(f"the condition of {c} is no truth value")
                    columns |= self.persist(c, src, self.tick(n.cond) & F.coalesce(cond.v, F.lit(False)) & there)
            self.put(columns)
            self.pre({c: n for c, n in cells.items() if isinstance(n, Pre)})
            self.aggregates({c: n for c, n in cells.items() if isinstance(n, Agg)})
        return self.df

    def gather(self, level: dict[str, int]) -> None:
        """Aggregates of time windows wait until a cell needs them, so that windows over cells of different levels share one pass."""
        needed: dict[str, int] = {}
        for c, n in self.ir.nodes.items():
            for d in [*deps(n), *([n.src] if isinstance(n, Pre) else [])]:
                needed[d] = min(level[c], needed.get(d, level[c]))
        for c, n in self.ir.nodes.items():
            if isinstance(n, Agg) and isinstance(self.ir.nodes[n.win], Win):
                level[c] = max(level[c], needed.get(c, 0) - 1)

    def after_start(self, got: Val, reads: list[str]) -> Val:
        """A function is absent until one of its arguments has ticked."""
        known = [r for r in reads if self.ir.nodes[r] is not None]
        if self.single and all(isinstance(self.ir.nodes[r], InputCell) for r in known):
            return got
        begun = F.lit(False)
        for r in known:
            x = self.val(r)
            begun = begun | x.v.isNotNull() | (x.err.isNotNull() if x.err is not None else F.lit(False))
        return Val(F.when(begun, got.v), got.kind, None if got.err is None else F.when(begun, got.err))

    def persist(self, cell: str, value: Val, tick: Column) -> dict[str, Column]:
        """The value at the last tick."""
        both = F.struct(value.v.alias("v"), (value.err if value.err is not None else F.lit(None).cast("string")).alias("e"))
        kept = F.last(F.when(tick, both), True).over(self.grow)
        return self.add(cell, Val(kept["v"], value.kind, kept["e"] if value.err is not None else None), tick)

    def inputs(self) -> None:
        columns: dict[str, Column] = {}
        grow = self.grow
        if not self.single:
            values = [c for c in self.df.columns if c not in (*self.key, "t", "src")]
            numbered = Window.partitionBy(*self.key).orderBy("t", F.array_position(F.lit(self.ranks), F.col("src")), *[F.col(f"`{c}`") for c in values])
            columns["_n"] = F.row_number().over(numbered)
            grow = numbered.rowsBetween(Window.unboundedPreceding, 0)
        for s in self.streams:
            cells = [c for c, n in self.ir.nodes.items() if isinstance(n, InputCell) and n.stream == s]
            tick = F.col("src") == s
            kept = F.last(F.when(tick, F.struct(*[F.col(f"`{s}:{c}`").alias(self.place[c]) for c in cells])), True).over(grow)
            for c in cells:
                own = F.col(f"`{s}:{c}`") if self.single else kept[self.place[c]]
                columns |= self.add(c, Val(own, kind_of(self.df.schema[f"{s}:{c}"].dataType)), F.lit(True) if self.single else tick)
        self.put(columns)
        self.df = self.df.select(*self.key, "t", "src", *[F.col(f"`{c}`") for c in columns])

    def pre(self, cells: dict[str, Pre]) -> None:
        for c, n in cells.items():
            src, default, tick = self.val(n.src), literal(n.default), self.tick(n.clock)
            both = F.struct(src.v.alias("v"), (src.err if src.err is not None else F.lit(None).cast("string")).alias("e"))
            at = Window.partitionBy(*self.key, *([] if self.always(n.clock) else [tick])).orderBy(*self.order)
            before = F.lag(both).over(at)
            err = before["e"] if src.err is not None else None
            value = F.coalesce(before["v"], default.v) if err is None else F.when(err.isNull(), F.coalesce(before["v"], default.v))
            if self.always(n.clock):
                self.put(self.add(c, Val(value, src.kind, err), tick))
                continue
            self.put({self.place[c] + "__now": F.struct(value.alias("v"), (err if err is not None else F.lit(None).cast("string")).alias("e"))})
            kept = F.last(F.when(tick, F.col(self.place[c] + "__now")), True).over(self.grow)
            self.put(self.add(c, Val(kept["v"], src.kind, kept["e"] if err is not None else None), tick))
            self.df = self.df.drop(self.place[c] + "__now")

    def aggregates(self, cells: dict[str, Agg]) -> None:
        if not cells:
            return
        delta = [c for c, n in cells.items() if self.by_delta(n)]
        if delta:
            self.delta({c: cells[c] for c in delta})
        rest = [c for c in cells if c not in delta]
        if self.strategy == "frame":
            self.blocks({c: cells[c] for c in rest if isinstance(self.ir.nodes[cells[c].win], Win) and cells[c].kind in ("SUM", "COUNT", "AVERAGE", "MIN", "MAX")})
        layer: dict[str, Column] = {}  # frames that nothing has to hold afterwards: one projection, one sort
        for c, n in cells.items():
            if c not in delta:
                layer |= self.frame(c, n)
        self.put(layer)

    def by_delta(self, n: Agg) -> bool:
        if self.strategy in ("frame", "collect") or n.kind not in INVERTIBLE | {"COUNTIF"} or not isinstance(self.ir.nodes[n.win], Win):
            return False
        if n.kind == "COUNTIF" and not isinstance(n.args[0], Const):
            return False
        src = self.ir.nodes[n.win].src
        exact = self.strategy == "delta" or not isinstance(self.df.schema[self.place[src]].dataType, (T.DoubleType, T.FloatType))
        return exact and src not in self.fails

    def delta(self, cells: dict[str, Agg]) -> None:
        """Every window shares one exploded log: the row itself, and a row at its time plus the width at which its value leaves."""
        wins = {n.win: self.ir.nodes[n.win] for n in cells.values()}
        spans = sorted({(w.src, w.width) for w in wins.values()})
        leave = [F.when(self.tick(src), F.struct((F.col("t") + width).alias("at"), F.lit(0).alias("o"), F.lit(i).alias("k"))) for i, (src, width) in enumerate(spans)]
        stay = F.struct(F.col("t").alias("at"), F.lit(1).alias("o"), F.lit(-1).alias("k"))
        base = self.df.columns
        rows = self.df.withColumn("_d", F.explode(F.filter(F.array(stay, *leave), lambda x: x.isNotNull())))
        run = Window.partitionBy(*self.key).orderBy("_d.at", "_d.o").rangeBetween(Window.unboundedPreceding, 0)  # with all rows of a time
        needs: dict[tuple[int, str, object], str] = {}
        for n in cells.values():
            i = spans.index((wins[n.win].src, wins[n.win].width))
            for what in {"SUM": ["sum"], "COUNT": ["count"], "AVERAGE": ["sum", "count"], "COUNTIF": ["if"]}[n.kind]:
                needs.setdefault((i, what, n.args[0].value if what == "if" else None), f"_r{len(needs)}")
        totals = {}
        for (i, what, arg), name in needs.items():
            src = spans[i][0]
            x = self.val(src)
            if what == "sum":
                weight = x.v if x.kind == "num" else F.lit(0)
            elif what == "count":
                weight = (x.v.isNotNull() if x.kind == "num" else F.lit(False)).cast("long")
            else:
                weight = (x.v.isNotNull() & REGISTRY["="].spark(x, literal(arg)).v).cast("long")
            signed = F.when((F.col("_d.o") == 1) & self.tick(src), weight).when(F.col("_d.k") == i, -weight)
            totals[name] = F.coalesce(F.sum(signed).over(run), F.lit(0))
        rows = rows.withColumns(totals).filter("_d.o = 1")
        self.df = rows.select(*[F.col(f"`{c}`") for c in base], *totals)
        columns = {}
        for c, n in cells.items():
            i = spans.index((wins[n.win].src, wins[n.win].width))
            get = lambda what, arg=None, i=i: F.col(needs[i, what, arg])
            if n.kind == "AVERAGE":
                value = Val(F.when(get("count") > 0, get("sum").cast("double") / get("count")), "num", F.when(get("count") == 0, F.lit(DIV0)))
            else:
                value = Val(get({"SUM": "sum", "COUNT": "count"}.get(n.kind, "if"), n.args[0].value if n.kind == "COUNTIF" else None), "num")
            columns |= self.at_trigger(c, n, value)
        self.put(columns)
        self.df = self.df.drop(*totals)

    def at_trigger(self, cell: str, n: Agg, value: Val) -> dict[str, Column]:
        """A window is worked out when its trigger ticks and may be stale afterwards."""
        win = self.ir.nodes[n.win]
        tick = self.tick(n.win) | self.any_tick([r for a in n.args for r in refs(a)])
        if isinstance(win, Win) and win.trigger is None or self.always(getattr(win, "trigger", None) or win.src):
            return self.add(cell, value, tick)
        return self.persist(cell, value, self.tick(n.win)) | {self.place[cell] + "__t": tick}

    def blocks(self, cells: dict[str, Agg]) -> None:
        """Time windows put together from two blocks: the parts that ``frame`` reads, all of one width at once."""
        needs: dict[int, dict[str, tuple[str, Column]]] = {}
        for n in cells.values():
            win = self.ir.nodes[n.win]
            src, tick = self.val(win.src), self.tick(win.src)
            own = needs.setdefault(win.width, {})
            x = src.v if self.always(win.src) else F.when(tick, src.v)
            wanted = ["sum"] if n.kind == "SUM" else ["count"] if n.kind == "COUNT" else ["sum", "count"] if n.kind == "AVERAGE" else [n.kind.lower()]
            if src.kind == "num":
                for what in wanted:
                    own.setdefault(self.part(win, what), ("sum", x.isNotNull().cast("long")) if what == "count" else (what, x))
            if src.err is not None:
                own.setdefault(self.part(win, "error"), ("max", F.when(tick, src.err)))
        for width, aggs in needs.items():
            if aggs:
                self.df = in_blocks(self.df, aggs, width, self.key)

    def part(self, win: Win, what: str) -> str:
        return f"{self.place[win.src]}__{what}_{win.width}"

    def frame(self, cell: str, n: Agg) -> dict[str, Column]:
        """Non-incremental form: a sliding frame that Spark aggregates anew for every row; gives columns still to be put."""
        win = self.ir.nodes[n.win]
        src, tick = self.val(win.src), self.tick(win.src)
        if isinstance(win, Win):
            over = Window.partitionBy(*self.key).orderBy("t").rangeBetween(-(win.width - 1), 0)
        else:
            over = Window.partitionBy(*self.key, *([] if self.always(win.src) else [tick])).orderBy(*self.order).rowsBetween(-(win.rows - 1), 0)
        x = src.v if self.always(win.src) else F.when(tick, src.v)
        made = lambda what, anew: F.col(self.part(win, what)) if isinstance(win, Win) and self.part(win, what) in self.df.columns else anew
        err = made("error", F.max(F.when(tick, src.err)).over(over)) if src.err is not None else None
        num = src.kind == "num"
        empty = F.lit(None).cast("double")
        count = F.coalesce(made("count", F.count(x).over(over)), F.lit(0)) if num else F.lit(0).cast("long")
        match n.kind:
            case "SUM":
                out = Val(F.coalesce(made("sum", F.sum(x).over(over)), F.lit(0)) if num else F.lit(0), "num", err)
            case "COUNT":
                out = Val(count, "num")
            case "AVERAGE":
                out = Val(made("sum", F.sum(x).over(over)).cast("double") / F.nullif(count, F.lit(0)) if num else empty, "num", F.coalesce(err, F.when(count == 0, F.lit(DIV0))) if err is not None else F.when(count == 0, F.lit(DIV0)))
            case "MIN" | "MAX":
                out = Val(F.coalesce(made(n.kind.lower(), (F.min if n.kind == "MIN" else F.max)(x).over(over)), F.lit(0)) if num else F.lit(0), "num", err)
            case "MEDIAN":
                out = Val(F.median(x).over(over) if num else empty, "num", F.when(count == 0, F.lit(NUM)))
            case "STDEV" | "VAR":
                f = F.stddev_samp if n.kind == "STDEV" else F.var_samp
                out = Val(F.when(count > 1, f(x.cast("double")).over(over)) if num else empty, "num", F.when(count < 2, F.lit(DIV0)))
            case _:
                self.collected(cell, n, over, src, tick)
                return {}
        if isinstance(win, Win) or self.always(win.src):
            return self.at_trigger(cell, n, out)
        else:
            self.put({self.place[cell] + "__now": F.struct(out.v.alias("v"), (out.err if out.err is not None else F.lit(None).cast("string")).alias("e"))})
            now = F.col(self.place[cell] + "__now")
            self.put(self.persist(cell, Val(now["v"], "num", now["e"] if out.err is not None else None), tick))
            self.df = self.df.drop(self.place[cell] + "__now")
            return {}

    def collected(self, cell: str, n: Agg, over, src: Val, tick: Column) -> None:
        """Aggregates with arguments over the window's list, oldest first; the list is made when the window ticks."""
        items = F.transform(F.array_sort(F.collect_list(F.when(tick & src.v.isNotNull(), F.struct("t", src.v.alias("v")))).over(over)), lambda s: s["v"])
        held = self.place[cell] + "__w"
        self.put({f"{held}_now": items})
        win_tick = self.tick(n.win)
        self.put({held: F.last(F.when(win_tick, F.col(f"`{held}_now`")), True).over(self.grow)})
        w = F.coalesce(F.col(f"`{held}`"), F.array())
        arg = self.expr(n.args[0])
        err = arg.err
        either = lambda own: own if err is None else F.coalesce(err, own)
        place = F.floor(arg.v).cast("int")
        inside = lambda size: (place >= 1) & (place <= size)
        if n.kind == "INDEX":
            out = Val(F.when(inside(F.size(w)), F.get(w, place - 1)), src.kind, either(F.when(~F.coalesce(inside(F.size(w)), F.lit(False)), F.lit(REF))))
        elif n.kind in ("LARGE", "SMALL"):
            s = F.sort_array(w, n.kind == "SMALL")
            ok = inside(F.size(s)) if src.kind == "num" else F.lit(False)
            out = Val(F.when(ok, F.get(s, place - 1)), "num", either(F.when(~F.coalesce(ok, F.lit(False)), F.lit(NUM))))
        elif src.kind != arg.kind:
            out = Val(F.lit(0), "num", err) if n.kind == "COUNTIF" else Val(F.lit(None).cast("int"), "num", either(F.lit(NA)))
        else:
            same = (lambda x: F.lower(x) == F.lower(arg.v)) if src.kind == "str" else (lambda x: x == F.coalesce(arg.v, F.lit(0) if src.kind == "num" else F.lit(False)))
            flags = F.transform(w, same)
            if n.kind == "COUNTIF":
                out = Val(F.size(F.filter(flags, lambda f: f)), "num", err)
            else:
                at = F.array_position(flags, True)
                out = Val(F.when(at > 0, at), "num", either(F.when(F.coalesce(at, F.lit(0)) == 0, F.lit(NA))))
        tick_all = win_tick | self.any_tick([r for a in n.args for r in refs(a)])
        self.put(self.add(cell, self.after_start(out, [r for a in n.args for r in refs(a)] + [self.ir.nodes[n.win].src]), tick_all))
        self.df = self.df.drop(held, f"{held}_now")



