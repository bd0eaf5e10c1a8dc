"""Each workload as a direct DataFrame program, without the sheet compiler; results equal the sheets'."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.formula import width_micros
from ..operators.enrich import asof_last
from ..operators.recurrence import kalman_scan
from ..operators.windows import in_blocks, win_totals
from ..workloads.sheets import BRACKETS


def vwap(trades: DataFrame, quotes: DataFrame, width: object = "5 minutes", strategy: str = "delta") -> DataFrame:
    """Windowed totals of trades, then two as-of joins for what persists, then a union; at equal times trades come before quotes."""
    sums = win_totals(trades, {"pv": F.col("price") * F.col("vol"), "v": F.col("vol").cast("long")}, width, ["sym"], strategy)
    priced = sums.withColumn("vwap", F.when(F.col("v") > 0, F.col("pv").cast("double") / F.col("v").cast("double"))).select("t", "sym", "vwap")
    at_trade = asof_last(priced, quotes.withColumnRenamed("price", "quote"), "sym", ["quote", "seller"], before=True)
    at_quote = asof_last(quotes.withColumnRenamed("price", "quote"), priced, "sym", ["vwap"])
    out = at_trade.unionByName(at_quote)
    return out.select("t", "sym", "seller", "vwap", (F.coalesce("quote", F.lit(0)) < F.coalesce("vwap", F.lit(0.0))).alias("bargain"))


def verbose_lang(tweets: DataFrame, width: object = "5 minutes") -> DataFrame:
    sums = win_totals(tweets, {"s": F.col("len"), "n": F.lit(1).cast("long")}, width, ["lang"])
    return sums.select("t", "lang", (F.col("s").cast("double") / F.col("n")).alias("avg_len"))


def road_toll(reports: DataFrame, short: object = 2160, long: object = 21600) -> DataFrame:
    near = win_totals(reports, {"cnt": F.lit(1).cast("long"), "stopped": (F.col("speed") < 5).cast("long"), "slow": (F.col("speed") < 30).cast("long")}, short, ["segment"])
    far = win_totals(near, {"s": F.col("speed"), "n": F.lit(1).cast("long")}, long, ["segment"]).withColumn("lav", F.col("s").cast("double") / F.col("n").cast("double"))
    free = (F.col("stopped") > 0) | (F.col("lav") >= 60) | (F.col("cnt") <= 2)
    return far.select("t", "segment", "cnt", "slow", "lav", "stopped", F.when(free, F.lit(0)).otherwise(2 * (F.col("cnt") - 2) * (F.col("cnt") - 2)).cast("long").alias("toll"))


def recency_avg(rows: DataFrame, key: str, n: int = 6) -> DataFrame:
    w = Window.partitionBy(key).orderBy("t")
    past = [F.col("x"), *[F.lag("x", i).over(w) for i in range(1, n)]]
    total = sum((F.coalesce(x * (n - i), F.lit(0)) for i, x in enumerate(past)), F.lit(0))
    weight = sum((F.when(x.isNotNull(), n - i).otherwise(0) for i, x in enumerate(past)), F.lit(0))
    return rows.select("t", key, "x", (total.cast("double") / weight).alias("y"))


def kalman(noisy: DataFrame, q: float = 0.01, r: float = 4.0) -> DataFrame:
    return kalman_scan(noisy, q, r, ["target"]).select("t", "target", "z", "x", "p", "gain")


def tax(rows: DataFrame) -> DataFrame:
    income = F.col("income")
    parts, marginal = F.lit(0.0), F.lit(BRACKETS[0][1])
    for i, (low, rate) in enumerate(BRACKETS):
        top = F.least(income, F.lit(BRACKETS[i + 1][0])) if i + 1 < len(BRACKETS) else income
        parts = parts + F.lit(rate) * F.greatest(F.lit(0), top - low).cast("double")
        marginal = F.when(income >= low, F.lit(rate)).otherwise(marginal)
    return rows.select("id", "income", parts.alias("tax"), marginal.alias("marginal"), F.when(income > 0, parts / income.cast("double")).alias("effective"))


def pong(balls: DataFrame, paddle: float = 1.0) -> DataFrame:
    grow = Window.partitionBy("game").orderBy("t")
    hit = F.when(F.col("vx") > 0, (paddle - F.col("x")) / F.col("vx"))
    m = F.pmod(F.col("y") + F.col("vy") * hit + 1, F.lit(4.0))
    aimed = balls.withColumns({"hit_t": hit, "hit_y": F.when(m <= 2, m - 1).otherwise(3 - m)})
    aimed = aimed.withColumn("now", F.coalesce(F.last("hit_y", True).over(grow.rowsBetween(Window.unboundedPreceding, 0)), F.lit(0.0)))
    return aimed.select("t", "game", "hit_t", "hit_y", (F.col("now") - F.coalesce(F.lag("now").over(grow), F.lit(0.0))).alias("move"))


def forecast(temps: DataFrame, n: int = 6, horizon: int = 1) -> DataFrame:
    w = Window.partitionBy("location").orderBy("t").rowsBetween(-(n - 1), 0)
    x, y = F.col("x"), F.col("y")
    k, sx, sy, sxx, sxy = (f.over(w).cast("double") for f in (F.count(x), F.sum(x), F.sum(y), F.sum(x * x), F.sum(x * y)))
    lined = temps.withColumns({"n": k, "slope": F.when(k >= 2, (k * sxy - sx * sy) / (k * sxx - sx * sx))})
    lined = lined.withColumn("intercept", (F.sum(y).over(w).cast("double") - F.col("slope") * F.sum(x).over(w).cast("double")) / F.col("n"))
    return lined.select("t", "location", "slope", "intercept", (F.col("intercept") + F.col("slope") * (x.cast("double") + horizon)).alias("forecast"))


def slow_window_sum(rows: DataFrame, src: str, width: object, key: str) -> DataFrame:
    """Non-incremental: nothing is taken out of a total.  Windows come from two blocks each, since a self join pairs every row with all of its window."""
    return in_blocks(rows, {"s": ("sum", F.col(src))}, width_micros(width), [key]).select(key, "t", "s")
