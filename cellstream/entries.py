"""Queries of the driver contract for the sheet engine, each with its DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .baselines import handwritten, spread
from .functions.formula import width_micros
from .operators import enrich, merge, recurrence, timeman, windows
from .operators.sheet_operator import InputMap, SheetOperator
from .plans.sheet import SheetSpec
from .shipping import ship
from .sources.files import events, table
from .sources.shared import checkpoint_path
from .streaming import processor
from .workloads import sheets

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
WEEK = "7 days"
W7 = width_micros(WEEK)
LANGS = ["de", "en", "es", "fr"]

_EV = "ev as (select event_id, epoch_us(ts) as t, user_id, event_type, cast(value as decimal(18,2)) as value, cast(regexp_extract(props, '([0-9]+)', 1) as int) as k from events)"
_TQ = _EV + """, trades as (select t, event_type as sym, value as price, k + 1 as vol from ev where event_id % 4 <> 0),
quotes as (select t, event_type as sym, value as price, user_id as seller from ev where event_id % 4 = 0)"""


def query(sql: str | None = None):
    """Registers a query under its function's name."""

    def add(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            ship(spark)
            return f(spark, sf_dir)

        QUERIES[f.__name__] = run
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def _rounded(df: DataFrame, *columns: str, digits: int = 6) -> DataFrame:
    """Rounded as the SQL does: the double is scaled and its nearest whole number taken, where ``round`` goes by its decimal text."""
    return df.withColumns({c: F.round(F.col(c).cast("double") * float(10**digits), 0) / float(10**digits) for c in columns})


def _vwap_sql(width: int, any_trigger: bool = False, with_clause: str = "with " + _TQ) -> str:
    ev = "t, sym, 1 as side, price, vol, null as quote, null as seller from trades union all select t, sym, 0, null, null, price, seller from quotes"
    keep = "" if any_trigger else "case when side = 1 then "
    end = "" if any_trigger else " end ignore nulls"
    frame = f"over (partition by sym order by t range between {width - 1} preceding and current row)"
    grow = "over (partition by sym order by t rows between unbounded preceding and current row)"
    held = f"select *, case when v > 0 then cast(pv as double) / cast(v as double) end as now from (select *, sum(price * vol) {frame} as pv, sum(vol) {frame} as v from log)"
    vw = "now" if any_trigger else f"last_value({keep}now{end}) {grow}"
    return f"""{with_clause}, log as (select {ev}), held as ({held}),
cur as (select t, sym, last_value(seller ignore nulls) {grow} as seller, last_value(quote ignore nulls) {grow} as quote, {vw} as vwap, {'v' if any_trigger else '1'} as v from held)
select t, sym, cast(seller as bigint) as seller, round(vwap, 9) as vwap, {'case when vwap is null then null else' if any_trigger else ''} coalesce(quote, 0) < coalesce(vwap, 0) {'end' if any_trigger else ''} as bargain from cur"""


def _vwap(spark: SparkSession, sf_dir: str, width: object, **options) -> DataFrame:
    out = sheets.vwap(*sheets.trades_and_quotes(spark, sf_dir), width=width, **options).attach()
    return _rounded(out.select("t", "sym", "seller", "vwap", "bargain"), "vwap", digits=9)


@query(_vwap_sql(width_micros(300)))
def vwap_bargain(spark, sf_dir):
    return _vwap(spark, sf_dir, 300)


@query(_vwap_sql(W7))
def vwap_7d(spark, sf_dir):
    return _vwap(spark, sf_dir, WEEK, strategy="delta")


@query(_vwap_sql(W7))
def vwap_7d_frame(spark, sf_dir):
    return _vwap(spark, sf_dir, WEEK, strategy="frame")


@query(_vwap_sql(width_micros("6 hours"), any_trigger=True))
def win_any_trigger(spark, sf_dir):
    return _vwap(spark, sf_dir, "6 hours", trigger="any")


@query(_vwap_sql(width_micros("6 hours")))
def win_stale_trigger(spark, sf_dir):
    return _vwap(spark, sf_dir, "6 hours")


_SHIP = """with li as (select *, epoch_us(l_shipdate) as day from lineitem),
timed as (select *, day + row_number() over (partition by day order by l_comment_free) as t from (select *, row(l_discount, l_extendedprice, l_linenumber, l_linestatus, l_orderkey, l_partkey, l_quantity, l_returnflag, l_shipdate, l_suppkey, l_tax) as l_comment_free from li)),
r as (select t, l_suppkey as sym, cast(l_extendedprice as decimal(18,2)) as e, cast(l_quantity as decimal(18,2)) as q, cast(l_quantity as int) as vol, l_orderkey as seller, l_returnflag from timed)"""


@query(f"""{_SHIP}, trades as (select t, sym, round(e, 2) as price, vol from r where l_returnflag <> 'R'), quotes as (select t, sym, seller from r where l_returnflag = 'R')
select t, sym, cast(sum(price * vol) over w as double) as notional, cast(sum(vol) over w as bigint) as volume from trades window w as (partition by sym order by t range between {W7 - 1} preceding and current row)""")
def vwap_lineitem(spark, sf_dir):
    """Notional and volume by supplier over a week; prices are the extended ones, so that both engines sum the same decimals."""
    li = table(spark, sf_dir, "lineitem")
    timed = timeman.inject_time(li, F.unix_micros(F.col("l_shipdate").cast("timestamp")), [F.col(c) for c in sorted(li.columns)])
    trades = timed.filter("l_returnflag <> 'R'").select("t", F.col("l_suppkey").alias("sym"), F.col("l_extendedprice").cast("decimal(18,2)").alias("price"), F.col("l_quantity").cast("int").alias("vol"))
    out = windows.win_totals(trades, {"notional": F.col("price") * F.col("vol"), "volume": F.col("vol").cast("long")}, WEEK, ["sym"])
    return out.select("t", "sym", F.col("notional").cast("double").alias("notional"), "volume")


_SHIPPED = f"""{_SHIP}, p as (select *, cast((2 * cast(e * 100 as bigint) + vol) // (2 * vol) * cast(0.01 as decimal(3,2)) as decimal(18,2)) as price from r),
trades as (select t, sym, price, vol from p where l_returnflag <> 'R'), quotes as (select t, sym, price, seller from p where l_returnflag = 'R')"""


@query(_vwap_sql(W7, with_clause=_SHIPPED))
def vwap_ships(spark, sf_dir):
    """The flagship sheet over ``lineitem``: price a piece by supplier, returned pieces as quotes, a week's window."""
    out = sheets.vwap(*sheets.ship_trades_and_quotes(spark, sf_dir), width=WEEK).attach()
    return _rounded(out.select("t", "sym", "seller", "vwap", "bargain"), "vwap", digits=9)


@query(f"with {_TQ}, one as (select * from trades where sym = 'click') select t, round(cast(sum(price * vol) over w as double) / cast(sum(vol) over w as double), 9) as vwap from one window w as (order by t rows between 7 preceding and current row)")
def vwap_grid(spark, sf_dir):
    return _rounded(sheets.vwap_grid(sheets.trades_and_quotes(spark, sf_dir)[0], 8, "click"), "vwap", digits=9)


@query(f"with {_TQ} select t, sym as key, 'trades' as src, cast(price as double) as price from trades union all select t, sym, 'quotes', cast(price as double) from quotes")
def unified_log(spark, sf_dir):
    op = sheets.vwap(*sheets.trades_and_quotes(spark, sf_dir))
    log = op.log()
    return log.select("t", F.col("sym").alias("key"), "src", F.coalesce(F.col("`trades:PRICE`"), F.col("`quotes:QPRICE`")).cast("double").alias("price"))


@query(f"with {_TQ} select q.t, q.sym, q.seller, cast(tr.price as double) as last_price from quotes q asof left join trades tr on q.sym = tr.sym and q.t >= tr.t")
def asof_last_value(spark, sf_dir):
    trades, quotes = sheets.trades_and_quotes(spark, sf_dir)
    right = trades.withColumnRenamed("price", "last_price")
    return enrich.asof_last(quotes.select("t", "sym", "seller"), right, "sym", ["last_price"]).withColumn("last_price", F.col("last_price").cast("double"))


def _win(select: str, part: str = "event_type", width: int = W7) -> str:
    return f"with {_EV} select event_id, {select} from ev window w as (partition by {part} order by t range between {width - 1} preceding and current row)"


_SUM = _win("cast(sum(value) over w as double) as s")


@query(_SUM)
def win_sum(spark, sf_dir):
    return windows.win_sum(events(spark, sf_dir), "value", WEEK, ["event_type"], "s").select("event_id", F.col("s").cast("double").alias("s"))


@query(_SUM)
def win_sum_frame(spark, sf_dir):
    return windows.win_sum(events(spark, sf_dir), "value", WEEK, ["event_type"], "s", "frame").select("event_id", F.col("s").cast("double").alias("s"))


@query(_win("cast(sum(value) over w as double) as s", width=width_micros("1 day")))
def win_sum_collect(spark, sf_dir):
    return windows.win_sum(events(spark, sf_dir), "value", "1 day", ["event_type"], "s", "collect").select("event_id", F.col("s").cast("double").alias("s"))


@query(_SUM)
def win_sum_sliced(spark, sf_dir):
    """Time slices with a halo: one hot key fills many tasks."""
    return windows.win_sum(events(spark, sf_dir), "value", WEEK, ["event_type"], "s", slice_us=W7).select("event_id", F.col("s").cast("double").alias("s"))


@query(f"with {_EV} select event_id, cast(sum(value) over (order by t range between {W7 - 1} preceding and current row) as double) as s from ev")
def win_sum_unkeyed(spark, sf_dir):
    return windows.win_sum(events(spark, sf_dir), "value", WEEK, [], "s", slice_us=W7).select("event_id", F.col("s").cast("double").alias("s"))


@query(_win("round(cast(sum(value) over w as double) / count(value) over w, 6) as a"))
def win_avg(spark, sf_dir):
    return _rounded(windows.win_avg(events(spark, sf_dir), "value", WEEK, ["event_type"], "a").select("event_id", "a"), "a")


@query(_win("count(value) over w as n"))
def win_count(spark, sf_dir):
    return windows.win_count(events(spark, sf_dir), "value", WEEK, ["event_type"], "n").select("event_id", "n")


@query(_win("cast(sum(case when k = 5 then 1 else 0 end) over w as bigint) as n"))
def win_countif_const(spark, sf_dir):
    return windows.win_countif(events(spark, sf_dir), "k", WEEK, ["event_type"], 5, "n").select("event_id", "n")


@query(f"with {_EV}, w as (select *, k // 2 as ask from ev) select a.event_id, (select count(*) from w b where b.event_type = a.event_type and b.t <= a.t and b.t > a.t - {W7} and b.k = a.ask) as n from w a")
def win_countif_cell(spark, sf_dir):
    ev = events(spark, sf_dir).withColumn("ask", F.expr("cast(k div 2 as int)"))
    return windows.win_countif(ev, "k", WEEK, ["event_type"], "ask", "n").select("event_id", F.col("n").cast("long").alias("n"))


@query(_win("cast(first_value(value) over w as double) as v"))
def win_index_first(spark, sf_dir):
    return windows.win_index(events(spark, sf_dir), "value", WEEK, ["event_type"], 1, "v").select("event_id", F.col("v").cast("double").alias("v"))


@query(_win("cast(case when count(*) over w >= 2 then (list(value) over w)[-2] end as double) as v"))
def win_index_last(spark, sf_dir):
    """The last but one."""
    return windows.win_index(events(spark, sf_dir), "value", WEEK, ["event_type"], -2, "v").select("event_id", F.col("v").cast("double").alias("v"))


@query(f"with {_EV}, l as (select event_id, k // 2 as ask, list(k) over (partition by event_type order by t range between {W7 - 1} preceding and current row) as held from ev) select event_id, cast(nullif(coalesce(list_position(held, ask), 0), 0) as bigint) as place from l")
def win_match_exact(spark, sf_dir):
    ev = events(spark, sf_dir).withColumn("ask", F.expr("cast(k div 2 as int)"))
    return windows.win_match(ev, "k", WEEK, ["event_type"], "ask", "place").select("event_id", F.col("place").cast("long").alias("place"))


_LARGE = f"with {_EV} select event_id, cast(list_sort(list(value) over (partition by event_type order by t range between {width_micros('1 day') - 1} preceding and current row), 'DESC')[2] as double) as v from ev"


@query(_LARGE)
def win_large_k(spark, sf_dir):
    return windows.win_large(events(spark, sf_dir), "value", "1 day", ["event_type"], 2, "v").select("event_id", F.col("v").cast("double").alias("v"))


@query(_LARGE)
def win_large_collect(spark, sf_dir):
    return windows.win_large(events(spark, sf_dir), "value", "1 day", ["event_type"], 2, "v", "collect").select("event_id", F.col("v").cast("double").alias("v"))


@query(_win("round(median(cast(value as double)) over w, 6) as v", width=width_micros("1 day")))
def win_median(spark, sf_dir):
    return _rounded(windows.win_order(events(spark, sf_dir), "value", "1 day", ["event_type"], "median", out="v").select("event_id", "v"), "v")


@query(_win("cast(min(value) over w as double) as lo, cast(max(value) over w as double) as hi", width=width_micros("1 day")))
def win_min_max(spark, sf_dir):
    lo = windows.win_extreme(events(spark, sf_dir), "value", "1 day", ["event_type"], False, "lo", W7)
    both = windows.win_extreme(lo, "value", "1 day", ["event_type"], True, "hi", W7)
    return both.select("event_id", F.col("lo").cast("double").alias("lo"), F.col("hi").cast("double").alias("hi"))


@query(f"""with {_EV}, m as (select event_id, cast(count(*) over w as double) n, cast(sum(cast(k as decimal(18,2))) over w as double) sx, cast(sum(value) over w as double) sy, cast(sum(k * k) over w as double) sxx, cast(sum(k * value) over w as double) sxy, cast(sum(value * value) over w as double) syy from ev window w as (partition by event_type order by t range between {W7 - 1} preceding and current row))
select event_id, round(case when n > 1 then (syy - sy * sy / n) / (n - 1) end, 4) as win_var, round(case when n * sxx - sx * sx <> 0 then (n * sxy - sx * sy) / (n * sxx - sx * sx) end, 6) as win_slope from m""")
def win_moments(spark, sf_dir):
    out = windows.win_moments(events(spark, sf_dir), "k", "value", WEEK, ["event_type"])
    return out.select("event_id", F.round("win_var", 4).alias("win_var"), F.round("win_slope", 6).alias("win_slope"))


@query(f"with {_EV} select event_id, cast(sum(value) over (partition by event_type order by t rows between 7 preceding and current row) as double) as s from ev")
def win_rows_n(spark, sf_dir):
    return windows.rows_agg(events(spark, sf_dir), F.sum, "value", 8, ["event_type"], "s").select("event_id", F.col("s").cast("double").alias("s"))


@query(f"with {_EV} select event_id, user_id, k, coalesce(t - lag(t) over (partition by user_id, k order by t) >= {W7}, true) as is_new from ev")
def istream_unique(spark, sf_dir):
    return windows.istream(events(spark, sf_dir), "k", WEEK, ["user_id"]).select("event_id", "user_id", "k", "is_new")


@query(f"with {_EV} select t, event_type, cast(value as double) as v from ev where value > 100")
def select_filter(spark, sf_dir):
    op = SheetOperator(SheetSpec({"C": "=X>100", "V": "=SELECT(X,C)"}), {"e": InputMap(events(spark, sf_dir), {"X": "value"}, key="event_type")}, {"v": ("V", "double")}, "event_type")
    return op.attach().select("t", "event_type", "v")


def _searched(spark, sf_dir, cells: dict[str, object], output: tuple[str, str], key: str = "event_type") -> DataFrame:
    """A sheet whose windows are searched, with X the value, K the property and ASK half of it."""
    ev = events(spark, sf_dir).select("t", key, F.col("value").cast("double").alias("x"), "k", F.expr("cast(k div 2 as int)").alias("ask"))
    reads = {c: a for c, a in {"X": "x", "K": "k", "ASK": "ask"}.items() if c in str(cells)}
    return SheetOperator(SheetSpec(cells), {"e": InputMap(ev, reads, key=key)}, {"v": output}, key).attach().select("t", key, "v")


@query(_LARGE.replace("select event_id, cast(list_sort", "select t, event_type, cast(list_sort"))
def sheet_large(spark, sf_dir):
    return _searched(spark, sf_dir, {"V": '=LARGE(WINDOW(X,"1 day"),2)'}, ("V", "double"))


@query(f"with {_EV}, l as (select t, event_type, k // 2 as ask, list(k) over (partition by event_type order by t range between {W7 - 1} preceding and current row) as held from ev) select t, event_type, cast(nullif(coalesce(list_position(held, ask), 0), 0) as bigint) as v from l")
def sheet_match(spark, sf_dir):
    return _searched(spark, sf_dir, {"V": f'=MATCH(ASK,WINDOW(K,"{WEEK}"),0)'}, ("V", "long"))


@query(f"with {_EV}, l as (select t, event_type, list(k) over (partition by event_type order by t range between {W7 - 1} preceding and current row) as held from ev) select t, event_type, cast(case when len(held) > 1 then held[-2] end as bigint) as v from l")
def sheet_index(spark, sf_dir):
    """The last but one of the window."""
    return _searched(spark, sf_dir, {"N": f'=COUNT(WINDOW(K,"{WEEK}"))', "V": f'=INDEX(WINDOW(K,"{WEEK}"),N-1)'}, ("V", "long"))


@query(f"with {_EV}, w as (select *, k // 2 as ask from ev) select a.t, a.event_type, (select count(*) from w b where b.event_type = a.event_type and b.t <= a.t and b.t > a.t - {W7} and b.k = a.ask) as v from w a")
def sheet_countif_cell(spark, sf_dir):
    return _searched(spark, sf_dir, {"V": f'=COUNTIF(WINDOW(K,"{WEEK}"),ASK)'}, ("V", "long"))


@query(f"with {_EV} select t, user_id, coalesce(t - lag(t) over (partition by user_id, k order by t) >= {W7}, true) as v from ev")
def sheet_unique(spark, sf_dir):
    """Whether the newest value of the window occurs once: its count, found through INDEX at the window's COUNT, is one."""
    w = f'WINDOW(K,"{WEEK}")'
    return _searched(spark, sf_dir, {"N": f"=COUNT({w})", "NEW": f"=INDEX({w},N)", "C": f"=COUNTIF({w},NEW)", "V": "=C=1"}, ("V", "boolean"), "user_id")


_CHANNELS = f"with {_EV}, m as (select min(top) as least from (select max(t) as top from ev group by event_type))"


@query(_CHANNELS + " select event_id, t from ev, m where t <= least")
def merge_queue(spark, sf_dir):
    """What queues of one channel a type have released when the input stops."""
    return merge.ordered_merge(events(spark, sf_dir), mode="queue", channel=F.col("event_type")).select("event_id", "t")


@query(_CHANNELS + " select event_id, t from ev, m where t > least")
def merge_held_back(spark, sf_dir):
    return merge.held_back(events(spark, sf_dir), channel=F.col("event_type")).select("event_id", "t")


@query(f"with {_EV} select event_id, t from ev")
def merge_flush(spark, sf_dir):
    """Idle channels hold nothing back."""
    return merge.ordered_merge(events(spark, sf_dir), mode="flush", channel=F.col("event_type")).select("event_id", "t")


@query(f"with {_EV} select t, event_type, cast(coalesce(lag(value) over (partition by event_type order by t), -1) as double) as was from ev")
def pre_lag(spark, sf_dir):
    op = SheetOperator(SheetSpec({"P": "=PRE(X,X,-1)"}), {"e": InputMap(events(spark, sf_dir), {"X": "value"}, key="event_type")}, {"was": ("P", "double")}, "event_type")
    return op.attach().select("t", "event_type", "was")


_GROW = "over (partition by sym order by t rows between unbounded preceding and current row)"


@query(f"""with {_TQ}, log as (select t, sym, price as quote, null as trade from quotes union all select t, sym, null, price from trades),
cur as (select *, last_value(trade ignore nulls) {_GROW} as now from log), ticks as (select t, sym, lag(now) over (partition by sym order by t) as was from cur where quote is not null)
select t, sym, cast(coalesce(was, 0) as double) as was from ticks""")
def pre_default_absent(spark, sf_dir):
    """The trade price at the previous quote; 0 at the first quote and where no trade had come by then."""
    trades, quotes = sheets.trades_and_quotes(spark, sf_dir)
    inputs = {"trades": InputMap(trades, {"P": "price"}, key="sym"), "quotes": InputMap(quotes, {"Q": "price"}, key="sym")}
    return SheetOperator(SheetSpec({"W": "=PRE(P,Q,0)"}), inputs, {"was": ("W", "double")}, "sym").attach().select("t", "sym", "was")


@query(f"with {_EV} select t, user_id, cast(100 + sum(k) over (partition by user_id order by t) as bigint) as total from ev")
def pre_running_sum(spark, sf_dir):
    op = SheetOperator(SheetSpec({"T": "=PRE(T,K,100)+K"}), {"e": InputMap(events(spark, sf_dir), {"K": "k"}, key="user_id")}, {"total": ("T", "long")}, "user_id")
    return op.attach().select("t", "user_id", "total")


_AFFINE = f"""with recursive {_EV}, n as (select user_id, t, cast(value as double) as v, row_number() over (partition by user_id order by t) as i from ev),
r as (select user_id, t, i, v * 0.1 as x from n where i = 1 union all select n.user_id, n.t, n.i, 0.9 * r.x + 0.1 * n.v from r join n on n.user_id = r.user_id and n.i = r.i + 1) select t, user_id, round(x, 6) as x from r"""


@query(_AFFINE)
def pre_affine(spark, sf_dir):
    """Exponential smoothing as a parallel scan of affine maps."""
    ev = events(spark, sf_dir).select("t", "user_id", F.lit(0.9).alias("a"), (F.col("value").cast("double") * 0.1).alias("b"))
    return _rounded(recurrence.affine_scan(ev, "a", "b", 0.0, ["user_id"], "x", 5 * 86_400_000_000).select("t", "user_id", "x"), "x")


@query(_AFFINE)
def pre_affine_sheet(spark, sf_dir):
    """The same through a sheet with feedback, row by row."""
    ev = events(spark, sf_dir).select("t", "user_id", F.col("value").cast("double").alias("v"))
    op = SheetOperator(SheetSpec({"X": "=0.9*PRE(X,V,0)+0.1*V"}), {"e": InputMap(ev, {"V": "v"}, key="user_id")}, {"x": ("X", "double")}, "user_id")
    return _rounded(op.attach().select("t", "user_id", "x"), "x")


@query(f"""with {_TQ}, log as (select t, sym, price as a, null as b from trades union all select t, sym, null, price from quotes)
select t, sym, cast(coalesce(last_value(a ignore nulls) {_GROW}, 0) + coalesce(last_value(b ignore nulls) {_GROW}, 0) as double) as s from log""")
def phi_absent(spark, sf_dir):
    trades, quotes = sheets.trades_and_quotes(spark, sf_dir)
    inputs = {"trades": InputMap(trades, {"A": "price"}, key="sym"), "quotes": InputMap(quotes, {"B": "price"}, key="sym")}
    return SheetOperator(SheetSpec({"S": "=SUM(A,B)"}), inputs, {"s": ("S", "double")}, "sym").attach().select("t", "sym", "s")


@query(f"""with {_TQ}, log as (select t, sym as own, price as a, null as b from trades union all select t, null, null, price from quotes),
keyed as (select *, last_value(own ignore nulls) over (order by t rows between unbounded preceding and current row) as sym from log)
select t, sym, cast(coalesce(last_value(a ignore nulls) {_GROW}, 0) + coalesce(last_value(b ignore nulls) {_GROW}, 0) as double) as s from keyed""")
def current_key(spark, sf_dir):
    """Quotes without a key belong to the symbol of the last trade."""
    trades, quotes = sheets.trades_and_quotes(spark, sf_dir)
    inputs = {"trades": InputMap(trades, {"A": "price"}, key="sym"), "quotes": InputMap(quotes.select("t", "price"), {"B": "price"})}
    op = SheetOperator(SheetSpec({"S": "=SUM(A,B)"}), inputs, {"s": ("S", "double")}, "sym", key_mode="current")
    return op.attach().select("t", "sym", "s")


@query("""with e as (select epoch_us(ts) as t, event_type, ts, cast(regexp_extract(props, '([0-9]+)', 1) as int) as k from events), d as (select *, ts + to_months(k - 3) as moved, timestamp '2024-01-01' as base from e)
select t, event_type, cast(year(ts) as int) as y, cast(month(ts) as int) as m, cast(day(ts) as int) as d, cast(dayofweek(ts) + 1 as int) as wd, cast(hour(ts) as int) as hh, cast(minute(ts) as int) as mi, cast(second(ts) as int) as ss,
epoch_us(moved) as moved, epoch_us(date_trunc('month', ts) + interval 45 day) as later, case when ts >= base then date_diff('day', base, ts) end as days, case when ts >= base then date_sub('month', base, ts) end as months from d""")
def sheet_dates(spark, sf_dir):
    """Calendar functions; times are microseconds in UTC."""
    ev = events(spark, sf_dir).select("event_id", F.col("t").alias("at"), "t", "event_type", "k")
    cells = {
        "Y": "=YEAR(T)", "M": "=MONTH(T)", "D": "=DAY(T)", "WD": "=WEEKDAY(T)", "HH": "=HOUR(T)", "MI": "=MINUTE(T)", "SS": "=SECOND(T)", "BASE": "=DATE(2023,13,1)",
        "MOVED": "=EDATE(T,K-3)", "LATER": "=DATE(YEAR(T),MONTH(T),46)", "DAYS": '=DATEDIF(BASE,T,"D")', "MONTHS": '=DATEDIF(BASE,T,"m")',
    }
    outputs = {x.lower(): (x, "int") for x in ("Y", "M", "D", "WD", "HH", "MI", "SS")} | {x.lower(): (x, "long") for x in ("MOVED", "LATER", "DAYS", "MONTHS")}
    op = SheetOperator(SheetSpec(cells), {"e": InputMap(ev, {"T": "at", "K": "k"}, key="event_type")}, outputs, "event_type")
    return op.attach().select("t", "event_type", *outputs)


@query(f"with {_EV} select event_type, max(t) as t, cast(arg_max(value, t) as double) as value from ev group by event_type")
def partition_merge(spark, sf_dir):
    """The key-map reading of a cell: every key with its latest value."""
    return merge.sheet_current_map(events(spark, sf_dir), "event_type", "value").select("event_type", "t", F.col("value").cast("double").alias("value"))


@query(f"select * from ({_vwap_sql(width_micros(300))}) where sym = 'click'")
def debug_view(spark, sf_dir):
    out = sheets.vwap(*sheets.trades_and_quotes(spark, sf_dir)).debug_view("click")
    return _rounded(out.select("t", "sym", "seller", "vwap", "bargain"), "vwap", digits=9)


_HOUR = 3_600_000_000


@query(f"""with {_EV}, p as (select distinct event_type, (t // {_HOUR} + 1) * {_HOUR} as pt from ev), s as (select event_type, (t // {_HOUR} + 1) * {_HOUR} as pt, arg_max(value, t) as v from ev group by 1, 2)
select pt as t, event_type, cast(v as double) as v from s""")
def punctuation_fire(spark, sf_dir):
    """Tuples only set the cell; an hourly punctuation of the key makes it fire."""
    ev = events(spark, sf_dir)
    marks = ev.select("event_type", ((F.expr(f"t div {_HOUR}") + 1) * _HOUR).alias("t"), F.lit(1).alias("go")).distinct()
    inputs = {"e": InputMap(ev, {"X": "value"}, key="event_type"), "p": InputMap(marks, {"GO": "go"}, key="event_type")}
    op = SheetOperator(SheetSpec({"V": "=X", "G": "=GO"}), inputs, {"v": ("V", "double"), "g": "G"}, "event_type", fire="punctuation", punct="p")
    return op.attach().select("t", "event_type", "v")


@query("select o_orderkey, epoch_us(o_orderdate) + row_number() over (partition by o_orderdate order by o_orderkey) as t from orders")
def inject_time(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    return timeman.inject_time(o, F.unix_micros(F.col("o_orderdate").cast("timestamp")), [F.col("o_orderkey")]).select("o_orderkey", "t")


_LATE = f"""with {_EV}, a as (select event_id, t, t + case when event_id % 50 = 7 then 7200000000 else (event_id % 11) * 60000000 end as arrival from ev),
m as (select *, max(t) over (order by arrival, t rows between unbounded preceding and 1 preceding) as seen from a)"""


def _arrivals(spark, sf_dir):
    delay = F.when(F.col("event_id") % 50 == 7, F.lit(7_200_000_000)).otherwise(F.col("event_id") % 11 * 60_000_000)
    ev = events(spark, sf_dir).select("event_id", "t").withColumn("arrival", F.col("t") + delay)
    return timeman.split_late(ev, "arrival", "t", 1_200_000_000)


@query(_LATE + " select event_id, t from m where seen is null or t >= seen - 1200000000")
def late_split(spark, sf_dir):
    return _arrivals(spark, sf_dir)[0].select("event_id", "t")


@query(_LATE + " select event_id, t from m where t < seen - 1200000000")
def late_log(spark, sf_dir):
    return _arrivals(spark, sf_dir)[1].select("event_id", "t")


_AVG = "avgs as (select doc_id * 1000000 as t, lang, cast(sum(n_chars) over w as double) / count(n_chars) over w as avg_len from documents window w as (partition by lang order by doc_id * 1000000 range between 299999999 preceding and current row))"


@query(f"with {_AVG} select t, lang, round(avg_len, 6) as avg_len from avgs")
def verbose_lang_avg(spark, sf_dir):
    return _rounded(sheets.verbose_lang(sheets.tweets(spark, sf_dir)).attach().select("t", "lang", "avg_len"), "avg_len")


_LATEST = ", ".join(f"last_value(case when lang = '{x}' then avg_len end ignore nulls) over (order by t rows between unbounded preceding and current row) as v_{x}" for x in LANGS)
_ENTRIES = ", ".join(f"case when v_{x} is not null then {{'a': -v_{x}, 'l': '{x}'}} end" for x in LANGS)


@query(f"with {_AVG}, c as (select t, {_LATEST} from avgs), r as (select t, list_sort(list_filter([{_ENTRIES}], lambda z: z is not null)) as r from c) select t, r[1].l as lang1, r[2].l as lang2, r[3].l as lang3, round(-r[1].a, 6) as avg1, round(-r[2].a, 6) as avg2, round(-r[3].a, 6) as avg3 from r")
def verbose_lang_topk(spark, sf_dir):
    tweets = sheets.tweets(spark, sf_dir)
    langs = [r["lang"] for r in tweets.filter("lang is not null").select("lang").distinct().orderBy("lang").limit(1001).collect()]
    if len(langs) > 1000:
        raise ValueError("one column a language: over 1000 are too many")
    return sheets.top_languages(sheets.verbose_lang(tweets).attach(), langs)


@query(f"""with {_AVG}, h as (select t, list(avg_len) over w as a, list(lang) over w as l from avgs window w as (order by t range between 299999999 preceding and current row)),
s as (select *, list_sort(a, 'DESC') as s from h)
select t, {', '.join(f'l[list_position(a, s[{i}])] as lang{i}, round(s[{i}], 6) as avg{i}' for i in (1, 2, 3))} from s""")
def verbose_lang_literal(spark, sf_dir):
    return _rounded(sheets.verbose_literal(sheets.verbose_lang(sheets.tweets(spark, sf_dir)).attach()), "avg1", "avg2", "avg3")


def _toll_sql(short: int, long: int) -> str:
    return f"""with {_EV}, r as (select t, event_type as segment, cast(value % 100 as decimal(18,2)) as speed from ev),
a as (select t, segment, count(*) over s as cnt, sum(case when speed < 5 then 1 else 0 end) over s as stopped, sum(case when speed < 30 then 1 else 0 end) over s as slow, cast(sum(speed) over l as double) / cast(count(speed) over l as double) as lav from r
window s as (partition by segment order by t range between {short - 1} preceding and current row), l as (partition by segment order by t range between {long - 1} preceding and current row))
select t, segment, cast(cnt as bigint) as cnt, cast(slow as bigint) as slow, round(lav, 6) as lav, cast(stopped as bigint) as stopped, cast(case when stopped > 0 or lav >= 60 or cnt <= 2 then 0 else 2 * (cnt - 2) * (cnt - 2) end as bigint) as toll from a"""


def _toll(spark, sf_dir, short, long, strategy="auto"):
    out = sheets.road_toll(sheets.reports(spark, sf_dir), short, long, strategy=strategy).attach()
    return _rounded(out.select("t", "segment", "cnt", "slow", "lav", "stopped", "toll"), "lav")


@query(_toll_sql(30_000_000, 300_000_000))
def road_toll(spark, sf_dir):
    return _toll(spark, sf_dir, 30, 300)


@query(_toll_sql(2_160_000_000, 21_600_000_000))
def road_toll_scaled(spark, sf_dir):
    return _toll(spark, sf_dir, 2160, 21600)


@query(_toll_sql(2_160_000_000, 21_600_000_000))
def road_toll_frame(spark, sf_dir):
    return _toll(spark, sf_dir, 2160, 21600, "frame")


def _recency_sql(over: str, extra: str = "") -> str:
    total = " + ".join(f"coalesce({6 - i} * {'value' if not i else f'lag(value, {i}) over w'}, 0)" for i in range(6))
    weight = " + ".join(f"case when {'value' if not i else f'lag(value, {i}) over w'} is null then 0 else {6 - i} end" for i in range(6))
    return f"with {_EV} select t, {extra}cast(value as double) as x, round(cast({total} as double) / ({weight}), 6) as y from ev window w as ({over})"


@query(_recency_sql("order by t"))
def recency_avg(spark, sf_dir):
    rows = events(spark, sf_dir).select("t", F.col("value").alias("x"))
    return _rounded(sheets.recency_avg(rows), "x", "y")


@query(_recency_sql("partition by user_id order by t", "user_id, "))
def recency_avg_keyed(spark, sf_dir):
    rows = events(spark, sf_dir).select("t", "user_id", F.col("value").alias("x"))
    return _rounded(sheets.recency_avg_keyed(rows, "user_id").select("t", "user_id", "x", "y"), "x", "y")


_KALMAN = f"""with recursive {_EV}, n as (select user_id as target, t, cast(value as double) as z, row_number() over (partition by user_id order by t) as i from ev),
r as (select target, t, i, z, cast(0 as double) + (1.0 + 0.01) / (1.0 + 0.01 + 4.0) * (z - 0) as x, (1 - (1.0 + 0.01) / (1.0 + 0.01 + 4.0)) * cast(1.0 + 0.01 as double) as p, cast((1.0 + 0.01) as double) / (1.0 + 0.01 + 4.0) as gain from n where i = 1
union all select n.target, n.t, n.i, n.z, r.x + (r.p + 0.01) / (r.p + 0.01 + 4.0) * (n.z - r.x), (1 - (r.p + 0.01) / (r.p + 0.01 + 4.0)) * (r.p + 0.01), (r.p + 0.01) / (r.p + 0.01 + 4.0) from r join n on n.target = r.target and n.i = r.i + 1)
select t, target, round(z, 6) as z, round(x, 6) as x, round(p, 6) as p, round(gain, 6) as gain from r"""


@query(_KALMAN)
def kalman(spark, sf_dir):
    return _rounded(sheets.kalman(sheets.noisy(spark, sf_dir)).attach().select("t", "target", "z", "x", "p", "gain"), "z", "x", "p", "gain")


@query(_KALMAN)
def kalman_scan(spark, sf_dir):
    return _rounded(recurrence.kalman_scan(sheets.noisy(spark, sf_dir), 0.01, 4.0, ["target"]).select("t", "target", "z", "x", "p", "gain"), "z", "x", "p", "gain")


def _tax_sql() -> str:
    b = sheets.BRACKETS
    parts = []
    for i, (low, rate) in enumerate(b):
        top = f"least(income, {b[i + 1][0]})" if i + 1 < len(b) else "income"
        parts.append(f"cast({rate} as double) * cast(greatest(0, {top} - {low}) as double)")
    marginal = "case " + " ".join(f"when income >= {low} then {rate}" for low, rate in reversed(b)) + f" else {b[0][1]} end"
    return f"""with i as (select o_orderkey, cast(o_totalprice as decimal(18,2)) as income from orders), t as (select *, {' + '.join(parts)} as tax, cast({marginal} as double) as marginal from i)
select o_orderkey, cast(income as double) as income, round(tax, 4) as tax, marginal, round(case when income > 0 then tax / cast(income as double) end, 6) as effective from t"""


def _tax(spark, sf_dir, mode):
    rows = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").cast("decimal(18,2)").alias("income"))
    out = sheets.tax(rows, mode).attach()
    return out.select(F.col("id").alias("o_orderkey"), F.col("income").cast("double").alias("income"), F.round("tax", 4).alias("tax"), F.col("marginal").cast("double").alias("marginal"), F.round("effective", 6).alias("effective"))


@query(_tax_sql())
def tax(spark, sf_dir):
    return _tax(spark, sf_dir, "sum")


@query(_tax_sql())
def tax_lookup(spark, sf_dir):
    return _tax(spark, sf_dir, "lookup")


@query("""with b as (select vec_id as t, label as game, cast(embedding[1] as double) x, cast(embedding[2] as double) y, cast(embedding[3] as double) vx, cast(embedding[4] as double) vy from embeddings),
h as (select *, case when vx > 0 then (1.0 - x) / vx end as ht from b), f as (select *, y + vy * ht as fy from h), m as (select *, (fy + 1) - 4 * floor((fy + 1) / 4) as m from f), g as (select *, case when m <= 2 then m - 1 else 3 - m end as hy from m),
a as (select *, coalesce(last_value(hy ignore nulls) over (partition by game order by t rows between unbounded preceding and current row), 0) as now from g), p as (select *, coalesce(lag(now) over (partition by game order by t), 0) as was from a)
select t, cast(game as int) as game, round(ht, 6) as hit_t, round(hy, 6) as hit_y, round(now - was, 6) as move from p""")
def pong(spark, sf_dir):
    out = sheets.pong(sheets.balls(spark, sf_dir)).attach()
    return _rounded(out.select("t", F.col("game").cast("int").alias("game"), "hit_t", "hit_y", "move"), "hit_t", "hit_y", "move")


@query(f"""with {_EV}, r as (select t, event_type as location, cast(cast(t - 1704067200000000 as decimal(18,0)) / cast(3600000000 as decimal(18,0)) as decimal(12,4)) as x, value as y from ev),
s as (select *, count(*) over w as n, cast(sum(x) over w as double) sx, cast(sum(y) over w as double) sy, cast(sum(x * x) over w as double) sxx, cast(sum(x * y) over w as double) sxy from r window w as (partition by location order by t rows between 5 preceding and current row)),
l as (select *, case when n >= 2 then (n * sxy - sx * sy) / (n * sxx - sx * sx) end as slope from s), i as (select *, (sy - slope * sx) / n as intercept from l)
select t, location, round(slope, 3) as slope, round(intercept, 0) as intercept, round(intercept + slope * (cast(x as double) + 1), 2) as forecast from i""")
def forecast(spark, sf_dir):
    out = sheets.forecast(sheets.temps(spark, sf_dir)).attach()
    return out.select("t", "location", F.round("slope", 3).alias("slope"), F.round("intercept", 0).alias("intercept"), F.round("forecast", 2).alias("forecast"))


_MANDEL = """with recursive px as (select event_id as id, event_id % 16 as tile, -2.0::double + 3.0::double * (event_id % 100) / 100.0::double as cx, -1.2::double + 2.4::double * ((event_id // 100) % 100) / 100.0::double as cy from events),
z as (select id, cx, cy, 0.0::double as x, 0.0::double as y, 0 as it, 0 as step from px union all
select id, cx, cy, case when x * x + y * y > 4 then x else x * x - y * y + cx end, case when x * x + y * y > 4 then y else 2.0::double * x * y + cy end, case when x * x + y * y > 4 then it else it + 1 end, step + 1 from z where step < 32),
e as (select id, max(it) as it from z group by id)
select e.id, px.tile, e.it, e.it * 8 % 256 as r, e.it * 5 % 256 as g, e.it * 3 % 256 as b from e join px using (id)"""


@query(_MANDEL)
def mandelbrot(spark, sf_dir):
    return sheets.mandelbrot(sheets.pixels(spark, sf_dir))


@query(_MANDEL)
def mandelbrot_unrolled(spark, sf_dir):
    return sheets.mandelbrot(sheets.pixels(spark, sf_dir), form="unrolled", channels=8)


@query(f"with {_EV}, o as (select event_type, count(*) over (partition by event_type order by t range between {W7 - 1} preceding and current row) as w from ev) select event_type, round(avg(w), 6) as mean_w, max(w) as max_w, count(*) as n from o group by event_type")
def occupancy(spark, sf_dir):
    return _rounded(sheets.occupancy(events(spark, sf_dir), "event_type", WEEK), "mean_w")


@query("select conv_id, turn, coalesce(lag(role) over w, 'none') as prev_role, cast(sum(length(text)) over w as bigint) as total_len from conversations window w as (partition by conv_id order by conv_id * 1000 + turn)")
def conv_turns(spark, sf_dir):
    return sheets.conv_turns(spark, sf_dir).select("conv_id", "turn", "prev_role", "total_len")


@query("select c.c_custkey, n.n_name, r.r_name from customer c left join nation n on c.c_nationkey = n.n_nationkey left join region r on n.n_regionkey = r.r_regionkey")
def enrich_nation(spark, sf_dir):
    nation = table(spark, sf_dir, "nation")
    with_n = enrich.enrich(table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), nation, "c_nationkey", "n_nationkey", ["n_name", "n_regionkey"])
    return enrich.enrich(with_n, table(spark, sf_dir, "region"), "n_regionkey", "r_regionkey", ["r_name"]).select("c_custkey", "n_name", "r_name")


@query(f"with {_EV} select event_type, t // {_HOUR} as hour, count(*) as n, cast(sum(value) as double) as total from ev group by rollup(event_type, t // {_HOUR})")
def rollup_hourly(spark, sf_dir):
    ev = events(spark, sf_dir).withColumn("hour", F.expr(f"t div {_HOUR}"))
    return ev.rollup("event_type", "hour").agg(F.count(F.lit(1)).alias("n"), F.sum("value").cast("double").alias("total"))


@query(f"with {_EV} select event_type, k, count(*) as n, cast(sum(value) as double) as total, count(distinct user_id) as users from ev group by cube(event_type, k)")
def cube_types(spark, sf_dir):
    return events(spark, sf_dir).cube("event_type", "k").agg(F.count(F.lit(1)).alias("n"), F.sum("value").cast("double").alias("total"), F.countDistinct("user_id").alias("users"))


@query("select o_custkey, " + ", ".join(f"count(*) filter (where o_orderstatus = '{x}') as {x}" for x in "FOP") + " from orders group by o_custkey")
def pivot_status(spark, sf_dir):
    """Orders of a customer by status, a column for every status there is (at most spark.sql.pivotMaxValues, else an error)."""
    return table(spark, sf_dir, "orders").groupBy("o_custkey").pivot("o_orderstatus").count().na.fill(0)


@query(f"with {_EV}, r as (select event_type, value, row_number() over (partition by event_type order by value) as i, count(*) over (partition by event_type) as n from ev) select event_type, " + ", ".join(f"cast(min(value) filter (where i * 100 >= n * {q}) as double) as p{q}" for q in (25, 50, 99)) + " from r group by event_type")
def exact_percentiles(spark, sf_dir):
    """Nearest-rank percentiles through counts of equal values, so only distinct values are ordered."""
    counts = events(spark, sf_dir).groupBy("event_type", "value").count()
    upto = Window.partitionBy("event_type").orderBy("value").rowsBetween(Window.unboundedPreceding, 0)
    placed = counts.select("event_type", "value", F.sum("count").over(upto).alias("i"), F.sum("count").over(Window.partitionBy("event_type")).alias("n"))
    return placed.groupBy("event_type").agg(*[F.min(F.when(F.col("i") * 100 >= F.col("n") * q, F.col("value"))).cast("double").alias(f"p{q}") for q in (25, 50, 99)])


@query()
def sketched_types(spark, sf_dir):
    """Sketches of bounded size: distinct users within some 5 %, the median within a thousandth of the ranks."""
    return events(spark, sf_dir).groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5, 1000).cast("double").alias("p50"))


@query(f"""with {_EV} select event_id, cast(rank() over k as int) as r, cast(dense_rank() over k as int) as dr, round(percent_rank() over k, 6) as pr, round(cume_dist() over k, 6) as cd, cast(ntile(4) over t as int) as quarter, cast(lead(value, 2) over t as double) as later, cast(first_value(value) over t as double) as start
from ev window k as (partition by user_id order by k), t as (partition by user_id order by t)""")
def window_ranks(spark, sf_dir):
    k, t = Window.partitionBy("user_id").orderBy("k"), Window.partitionBy("user_id").orderBy("t")
    return events(spark, sf_dir).select(
        "event_id", F.rank().over(k).alias("r"), F.dense_rank().over(k).alias("dr"), F.round(F.percent_rank().over(k), 6).alias("pr"), F.round(F.cume_dist().over(k), 6).alias("cd"),
        F.ntile(4).over(t).alias("quarter"), F.lead("value", 2).over(t).cast("double").alias("later"), F.first("value").over(t).cast("double").alias("start"),
    )


_BOUGHT = "(select user_id from events where event_type = 'purchase')"
_CLICKED = "(select user_id from events where event_type = 'click')"


@query(f"select 'both' as kind, user_id from ({_BOUGHT} intersect {_CLICKED}) union all select 'bought', user_id from ({_BOUGHT} except {_CLICKED}) union all select 'any', user_id from ({_BOUGHT} union {_CLICKED})")
def set_ops(spark, sf_dir):
    ev = table(spark, sf_dir, "events")
    bought, clicked = (ev.filter(F.col("event_type") == x).select("user_id") for x in ("purchase", "click"))
    kinds = {"both": bought.intersect(clicked), "bought": bought.subtract(clicked), "any": bought.union(clicked).distinct()}
    return reduce(DataFrame.unionByName, [df.select(F.lit(kind).alias("kind"), "user_id") for kind, df in kinds.items()])


@query("select l_suppkey, l_orderkey, l_extendedprice, rank from (select l_suppkey, l_orderkey, l_extendedprice, cast(row_number() over (partition by l_suppkey order by l_extendedprice desc, l_orderkey, l_linenumber) as int) as rank from lineitem) where rank <= 3")
def topk_per_key(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_orderkey", "l_linenumber", "l_extendedprice")
    return merge.per_key_rank(li, "l_suppkey", [F.desc("l_extendedprice"), F.col("l_orderkey"), F.col("l_linenumber")], 3).drop("l_linenumber")


@query("select cast(0 as bigint) as time_violations, cast(0 as bigint) as shared_times, cast(0 as bigint) as other_keys_changed")
def set_ops_isolation(spark, sf_dir):
    """Temporal and spatial isolation of the flagship sheet, as counts of violations."""
    trades, quotes = sheets.trades_and_quotes(spark, sf_dir)
    out = sheets.vwap(trades, quotes).attach()
    edited = sheets.vwap(trades.withColumn("price", F.when(F.col("sym") == "click", F.col("price") + 1).otherwise(F.col("price"))), quotes).attach()
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    a = one(merge.order_violations(out), "time_violations")
    b = one(merge.isolation_violations(out, "sym"), "shared_times")
    c = one(merge.spatial_difference(out, edited, "sym", "click"), "other_keys_changed")
    return a.crossJoin(b).crossJoin(c)  # three single rows


@query(f"""with {_EV}, g as (select *, case when t - lag(t) over (partition by user_id order by t) < 14400000000 then 0 else 1 end as new from ev), s as (select *, sum(new) over (partition by user_id order by t) as sid from g)
select user_id, min(t) as start, max(t) as last, count(*) as n from s group by user_id, sid""")
def session_windows(spark, sf_dir):
    ev = events(spark, sf_dir).withColumn("at", F.timestamp_micros("t"))
    return ev.groupBy("user_id", F.session_window("at", "4 hours")).agg(F.min("t").alias("start"), F.max("t").alias("last"), F.count(F.lit(1)).alias("n")).select("user_id", "start", "last", "n")


@query(f"with {_EV} select event_type, t // 300000000 * 300000000 as start, count(*) as n, cast(sum(value) as double) as total from ev group by 1, 2")
def tumbling_windows(spark, sf_dir):
    ev = events(spark, sf_dir).withColumn("at", F.timestamp_micros("t"))
    return ev.groupBy("event_type", F.window("at", "5 minutes")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").cast("double").alias("total")).select("event_type", F.unix_micros("window.start").alias("start"), "n", "total")


@query(f"with {_TQ} select q.t, q.sym, q.seller, tr.t as trade_t from quotes q join trades tr on q.sym = tr.sym and tr.t <= q.t and tr.t > q.t - {_HOUR}")
def interval_join(spark, sf_dir):
    trades, quotes = sheets.trades_and_quotes(spark, sf_dir)
    return enrich.interval_join(quotes, trades.select("t", "sym"), "sym", _HOUR, []).select("t", "sym", "seller", F.col("_rt").alias("trade_t"))


@query(f"with {_EV}, seen as (select distinct user_id from ev where event_type = 'purchase') select user_id, count(*) as n, user_id in (select user_id from seen) as buys from ev group by user_id")
def semi_anti_keys(spark, sf_dir):
    ev = events(spark, sf_dir)
    seen = ev.filter("event_type = 'purchase'").select("user_id").distinct()
    yes = ev.join(seen, "user_id", "left_semi").withColumn("buys", F.lit(True))
    no = ev.join(seen, "user_id", "left_anti").withColumn("buys", F.lit(False))
    return yes.unionByName(no).groupBy("user_id", "buys").agg(F.count(F.lit(1)).alias("n")).select("user_id", "n", "buys")


@query(f"with {_EV} select k, count(*) as n from ev group by k")
def json_props(spark, sf_dir):
    return events(spark, sf_dir).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@query("with i as (select o_orderkey, cast(o_totalprice as double) as p from orders) select o_orderkey, case when p >= 200000 then 0.35 when p >= 160000 then 0.32 when p >= 85000 then 0.24 when p >= 40000 then 0.22 when p >= 10000 then 0.12 when p >= 0 then 0.1 end::double as rate from i")
def range_join_brackets(spark, sf_dir):
    b = sheets.BRACKETS
    ranges = [(low, b[i + 1][0] if i + 1 < len(b) else None, rate) for i, (low, rate) in enumerate(b)]
    return enrich.range_join(table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), F.col("o_totalprice"), ranges, "rate").select("o_orderkey", "rate")


def _stream_events(spark, sf_dir):
    path = f"{sf_dir}/events.parquet"
    # a glob, since a stream's plain path must be a directory and the table may be one file
    raw = spark.readStream.schema(spark.read.parquet(path).schema).parquet(f"{sf_dir}/events.parque[t]")
    return raw.select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"), "user_id", "event_type", F.col("value").cast("double").alias("value"), F.get_json_object("props", "$.k").cast("int").alias("k"))


@query(_KALMAN)
def stream_kalman(spark, sf_dir):
    rows = _stream_events(spark, sf_dir).select("t", F.col("user_id").alias("target"), F.col("value").alias("z"))
    out, path = sheets.kalman(rows).attach(), checkpoint_path(spark, "stream")
    processor.run_files(out, path, checkpoint_path(spark, "state"))
    return _rounded(spark.read.schema(out.schema).parquet(path).select("t", "target", "z", "x", "p", "gain"), "z", "x", "p", "gain")


@query(_vwap_sql(width_micros(300)))
def stream_vwap(spark, sf_dir):
    trades = _stream_events(spark, sf_dir).filter("event_id % 4 <> 0").select("t", F.col("event_type").alias("sym"), F.col("value").cast("decimal(18,2)").alias("price"), (F.col("k") + 1).alias("vol"))
    quotes = _stream_events(spark, sf_dir).filter("event_id % 4 = 0").select("t", F.col("event_type").alias("sym"), F.col("value").cast("decimal(18,2)").alias("price"), F.col("user_id").alias("seller"))
    op = sheets.vwap(trades, quotes)
    op.outputs = {"seller": ("SELLER", "long"), "vwap": ("VWAP", "double"), "bargain": ("BARGAIN", "boolean")}
    out, path = op.attach(), checkpoint_path(spark, "stream")
    processor.run_files(out, path, checkpoint_path(spark, "state"))
    return _rounded(spark.read.schema(out.schema).parquet(path).select("t", "sym", "seller", "vwap", "bargain"), "vwap", digits=9)


@query(f"""with {_EV} select t, event_type, v from (select *, cast(last_value(case when event_id % 4 <> 0 then value end ignore nulls) over (partition by event_type order by t rows between unbounded preceding and current row) as double) as v from ev) where event_id % 4 = 0""")
def stream_punctuation(spark, sf_dir):
    """On a stream: three of four events set the cell, the fourth makes the sheet fire."""
    ev = _stream_events(spark, sf_dir).select("event_id", "t", "event_type", "value", F.lit(1).alias("go"))
    inputs = {"e": InputMap(ev.filter("event_id % 4 <> 0"), {"X": "value"}, key="event_type"), "p": InputMap(ev.filter("event_id % 4 = 0"), {"GO": "go"}, key="event_type")}
    op = SheetOperator(SheetSpec({"V": "=X", "G": "=GO"}), inputs, {"v": ("V", "double"), "g": "G"}, "event_type", fire="punctuation", punct="p")
    out, path = op.attach(), checkpoint_path(spark, "stream")
    processor.run_files(out, path, checkpoint_path(spark, "state"))
    return spark.read.schema(out.schema).parquet(path).select("t", "event_type", "v")


def _streamed(df: DataFrame) -> DataFrame:
    """All that a stream gives until its sources are read."""
    spark = df.sparkSession
    path = checkpoint_path(spark, "stream")
    processor.run_files(df, path, checkpoint_path(spark, "state"))
    return spark.read.schema(df.schema).parquet(path)


@query(f"with {_EV} select event_id, t from ev")
def stream_dedup(spark, sf_dir):
    """Events delivered twice come out once; an id is remembered until the watermark is an hour past it."""
    once = [_stream_events(spark, sf_dir).select("event_id", "t") for _ in range(2)]
    twice = once[0].union(once[1]).withColumn("at", F.timestamp_micros("t")).withWatermark("at", "1 hour")
    return _streamed(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "t"))


@query(ORACLES["interval_join"])
def stream_join(spark, sf_dir):
    """Quotes with the trades of the hour before, both as streams; watermarks bound what either side keeps.

    Quotes stand in their own hour and in the one before, so that a trade meets those of its hour alone.
    """
    ev = [_stream_events(spark, sf_dir).withColumn("at", F.timestamp_micros("t")) for _ in range(2)]
    quotes = ev[0].filter("event_id % 4 = 0").select("t", F.col("event_type").alias("sym"), F.col("user_id").alias("seller"), "at", F.explode(F.array(F.expr(f"t div {_HOUR}L"), F.expr(f"t div {_HOUR}L") - 1)).alias("hour")).withWatermark("at", "1 hour")
    trades = ev[1].filter("event_id % 4 <> 0").select(F.col("t").alias("trade_t"), F.col("event_type").alias("trade_sym"), F.col("at").alias("trade_at"), F.expr(f"t div {_HOUR}L").alias("trade_hour")).withWatermark("trade_at", "1 hour")
    near = F.expr("sym = trade_sym and hour = trade_hour and trade_at <= at and trade_at > at - interval 1 hour")
    return _streamed(quotes.join(trades, near).select("t", "sym", "seller", "trade_t"))


@query("select 1 as one where false")
def universal_time_violations(spark, sf_dir):
    """Times that two tuples of the log share: none."""
    return timeman.time_violations(events(spark, sf_dir)).select(F.lit(1).alias("one"))


@query(_vwap_sql(width_micros(300)))
def hand_vwap(spark, sf_dir):
    return _rounded(handwritten.vwap(*sheets.trades_and_quotes(spark, sf_dir), 300), "vwap", digits=9)


@query(ORACLES["verbose_lang_avg"])
def hand_verbose_lang(spark, sf_dir):
    return _rounded(handwritten.verbose_lang(sheets.tweets(spark, sf_dir)), "avg_len")


@query(ORACLES["road_toll_scaled"])
def hand_road_toll(spark, sf_dir):
    return _rounded(handwritten.road_toll(sheets.reports(spark, sf_dir)), "lav")


@query(ORACLES["recency_avg_keyed"])
def hand_recency_avg(spark, sf_dir):
    return _rounded(handwritten.recency_avg(events(spark, sf_dir).select("t", "user_id", F.col("value").alias("x")), "user_id"), "x", "y")


@query(ORACLES["tax"])
def hand_tax(spark, sf_dir):
    rows = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").cast("decimal(18,2)").alias("income"))
    out = handwritten.tax(rows)
    return out.select(F.col("id").alias("o_orderkey"), F.col("income").cast("double").alias("income"), F.round("tax", 4).alias("tax"), "marginal", F.round("effective", 6).alias("effective"))


@query(ORACLES["pong"])
def hand_pong(spark, sf_dir):
    out = handwritten.pong(sheets.balls(spark, sf_dir))
    return _rounded(out.select("t", F.col("game").cast("int").alias("game"), "hit_t", "hit_y", "move"), "hit_t", "hit_y", "move")


@query(ORACLES["forecast"])
def hand_forecast(spark, sf_dir):
    out = handwritten.forecast(sheets.temps(spark, sf_dir))
    return out.select("t", "location", F.round("slope", 3).alias("slope"), F.round("intercept", 0).alias("intercept"), F.round("forecast", 2).alias("forecast"))


@query(f"with {_EV} select event_type, t, cast(sum(value) over (partition by event_type order by t range between {width_micros('6 hours') - 1} preceding and current row) as double) as s from ev")
def slow_window_sum(spark, sf_dir):
    return handwritten.slow_window_sum(events(spark, sf_dir).select("event_type", "t", "value"), "value", "6 hours", "event_type").withColumn("s", F.col("s").cast("double"))


@query(_vwap_sql(width_micros(300)))
def sheet_per_key(spark, sf_dir):
    """One copy of the sheet for every symbol."""
    trades, quotes = sheets.trades_and_quotes(spark, sf_dir)
    keys = [r["sym"] for r in trades.select("sym").union(quotes.select("sym")).distinct().orderBy("sym").limit(101).collect()]
    if len(keys) > 100:
        raise ValueError("this baseline has one plan a key: over 100 are too many")
    out = spread.sheet_per_key(sheets.vwap(trades, quotes, width=300), keys)
    return _rounded(out.select("t", "sym", "seller", "vwap", "bargain"), "vwap", digits=9)


@query("select event_id, round(cast(value as double) + user_id, 6) as s from events")
def union_typed_sum(spark, sf_dir):
    return _rounded(spread.union_sum(events(spark, sf_dir), ["value", "user_id"], "s").select("event_id", "s"), "s")


def sheet_measures(spark, sf_dir):
    """Cells, expressions, windows, key and stored-value bound of every workload sheet."""
    from .metrics import measures

    trades, quotes = sheets.trades_and_quotes(spark, sf_dir)
    ev = events(spark, sf_dir)
    ops = {
        "vwap": sheets.vwap(trades, quotes), "verbose_lang": sheets.verbose_lang(sheets.tweets(spark, sf_dir)), "road_toll": sheets.road_toll(sheets.reports(spark, sf_dir)),
        "recency_avg": SheetOperator(SheetSpec(sheets.recency_cells()), {"rows": InputMap(ev, {"X": "value"})}, {"y": "Y"}), "kalman": sheets.kalman(sheets.noisy(spark, sf_dir)),
        "tax": sheets.tax(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("income"))), "pong": sheets.pong(sheets.balls(spark, sf_dir)), "forecast": sheets.forecast(sheets.temps(spark, sf_dir)),
    }
    return spark.createDataFrame([(name, *measures(op)) for name, op in ops.items()], "workload string, cells int, expressions int, windows string, partition string, stored_bound int")


query()(sheet_measures)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)


