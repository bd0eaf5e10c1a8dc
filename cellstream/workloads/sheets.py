"""Workload sheets and their operators; every threshold and width is a parameter."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.sheet_operator import InputMap, SheetOperator
from ..plans.sheet import SheetSpec
from ..sources.files import events, table


def _width(width: object) -> str:
    """A width inside a formula: seconds, or quoted text."""
    return f"{width}" if isinstance(width, (int, float)) else f'"{width}"'


def trades_and_quotes(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    ev = events(spark, sf_dir)
    trades = ev.filter("event_id % 4 <> 0").select("t", F.col("event_type").alias("sym"), F.col("value").alias("price"), (F.col("k") + 1).alias("vol"))
    quotes = ev.filter("event_id % 4 = 0").select("t", F.col("event_type").alias("sym"), F.col("value").alias("price"), F.col("user_id").alias("seller"))
    return trades, quotes


def ship_trades_and_quotes(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """``lineitem`` as trades and quotes by supplier; times are injected over the whole table, since ships are day-grained."""
    from ..operators.timeman import inject_time

    li = table(spark, sf_dir, "lineitem")
    day = F.unix_micros(F.col("l_shipdate").cast("timestamp"))
    timed = inject_time(li, day, [F.col(c) for c in sorted(li.columns)])
    price = (F.col("l_extendedprice").cast("decimal(18,2)") / F.col("l_quantity").cast("decimal(18,2)")).cast("decimal(18,2)")
    rows = timed.select("t", F.col("l_suppkey").alias("sym"), price.alias("price"), F.col("l_quantity").cast("int").alias("vol"), F.col("l_orderkey").alias("seller"), "l_returnflag")
    return rows.filter("l_returnflag <> 'R'").select("t", "sym", "price", "vol"), rows.filter("l_returnflag = 'R'").select("t", "sym", "price", "seller")


def vwap(trades: DataFrame, quotes: DataFrame, width: object = "5 minutes", trigger: str | None = None, strategy: str = "auto", **options) -> SheetOperator:
    """Volume-weighted average price of a sliding window for each symbol, and quotes below it."""
    tail = ',"any"' if trigger == "any" else ""
    sheet = SheetSpec({
        "PV": "=PRICE*VOL",
        "SPV": f'=SUM(WINDOW(PV,{_width(width)}{tail}))',
        "SV": f'=SUM(WINDOW(VOL,{_width(width)}{tail}))',
        "VWAP": "=SPV/SV",
        "BARGAIN": "=QPRICE<VWAP",
    })
    inputs = {"trades": InputMap(trades, {"PRICE": "price", "VOL": "vol"}, key="sym"), "quotes": InputMap(quotes, {"QPRICE": "price", "SELLER": "seller"}, key="sym")}
    return SheetOperator(sheet, inputs, {"seller": "SELLER", "vwap": "VWAP", "bargain": "BARGAIN"}, "sym", strategy, **options)


def vwap_grid(trades: DataFrame, rows: int, sym: object) -> DataFrame:
    """A fixed grid of rows for one symbol, without windows by time or partitions."""
    one = trades.filter(F.col("sym") == sym)
    sheet = SheetSpec({"PV": "=PRICE*VOL", "VWAP": f"=SUM(ROWS.WINDOW(PV,{rows}))/SUM(ROWS.WINDOW(VOL,{rows}))"})
    return SheetOperator(sheet, {"trades": InputMap(one, {"PRICE": "price", "VOL": "vol"})}, {"vwap": "VWAP"}).attach()


def tweets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select((F.col("doc_id") * 1_000_000).alias("t"), "lang", F.col("n_chars").alias("len"))


def verbose_lang(rows: DataFrame, width: object = "5 minutes", strategy: str = "auto") -> SheetOperator:
    """Average length by language over a sliding window."""
    return SheetOperator(SheetSpec({"AVG": f'=AVERAGE(WINDOW(LEN,{_width(width)}))'}), {"tweets": InputMap(rows, {"LEN": "len"}, key="lang")}, {"avg_len": "AVG"}, "lang", strategy)


def top_languages(averages: DataFrame, langs: list[str], k: int = 3, slice_us: int = 600_000_000) -> DataFrame:
    """Second sheet, without a key: the latest average of every language, and the k largest.

    The constant key is cut into time slices: last values of each slice are carried over
    (one row a slice), and rows continue from there, so no task orders the whole stream.
    """
    wide = averages.select("t", F.expr(f"t div {slice_us}L").alias("s"), *[F.when(F.col("lang") == x, F.col("avg_len")).alias(f"v{i}") for i, x in enumerate(langs)])
    names = [f"v{i}" for i in range(len(langs))]
    ends = wide.groupBy("s").agg(*[F.max_by(c, F.when(F.col(c).isNotNull(), F.col("t"))).alias(c) for c in names])
    before = Window.orderBy("s").rowsBetween(Window.unboundedPreceding, -1)
    carry = ends.select("s", *[F.last(c, True).over(before).alias(f"c_{c}") for c in names])
    local = Window.partitionBy("s").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    now = wide.join(carry, "s").select("t", *[F.coalesce(F.last(c, True).over(local), F.col(f"c_{c}")).alias(c) for c in names])
    entries = F.array_sort(F.filter(F.array(*[F.when(F.col(c).isNotNull(), F.struct((-F.col(c)).alias("a"), F.lit(x).alias("l"))) for c, x in zip(names, langs, strict=True)]), lambda z: z.isNotNull()))
    ranked = now.withColumn("r", entries)
    return ranked.select("t", *[F.get("r", F.lit(i))["l"].alias(f"lang{i + 1}") for i in range(k)], *[F.round(-F.get("r", F.lit(i))["a"], 6).alias(f"avg{i + 1}") for i in range(k)])


def verbose_literal(averages: DataFrame, width: object = "5 minutes", k: int = 3) -> DataFrame:
    """The other reading: the k-th largest of all averages in the window, by LARGE, and the language by MATCH and INDEX."""
    cells: dict[str, object] = {}
    for i in range(1, k + 1):
        cells[f"A{i}"] = f'=LARGE(WINDOW(AVG,{_width(width)}),{i})'
        cells[f"M{i}"] = f'=MATCH(A{i},WINDOW(AVG,{_width(width)}),0)'
        cells[f"L{i}"] = f'=INDEX(WINDOW(LANG,{_width(width)}),M{i})'
    op = SheetOperator(SheetSpec(cells), {"averages": InputMap(averages, {"AVG": "avg_len", "LANG": "lang"})}, {f"lang{i}": f"L{i}" for i in range(1, k + 1)} | {f"avg{i}": f"A{i}" for i in range(1, k + 1)})
    return op.attach()


def reports(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events(spark, sf_dir).select("t", F.col("event_type").alias("segment"), F.col("user_id").alias("vehicle"), (F.col("value") % 100).cast("decimal(18,2)").alias("speed"), F.col("k").alias("pos"))


def road_toll(rows: DataFrame, short: object = 2160, long: object = 21600, stop: int = 5, slow: int = 30, limit: int = 60, free: int = 2, base: int = 2, strategy: str = "auto") -> SheetOperator:
    """Tolls by segment from short windows of report counts and long windows of speeds."""
    sheet = SheetSpec({
        "CNT": f"=COUNT(WINDOW(SPEED,{_width(short)}))",
        "IS_STOP": f"=IF(SPEED<{stop},1,0)",
        "STOPPED": f"=SUM(WINDOW(IS_STOP,{_width(short)}))",
        "IS_SLOW": f"=IF(SPEED<{slow},1,0)",
        "SLOW": f"=SUM(WINDOW(IS_SLOW,{_width(short)}))",
        "LAV": f"=SUM(WINDOW(SPEED,{_width(long)}))/COUNT(WINDOW(SPEED,{_width(long)}))",
        "TOLL": f"=IF(OR(STOPPED>0,LAV>={limit},CNT<={free}),0,{base}*(CNT-{free})*(CNT-{free}))",
    })
    return SheetOperator(sheet, {"reports": InputMap(rows, {"SPEED": "speed"}, key="segment")}, {"cnt": ("CNT", "long"), "slow": ("SLOW", "long"), "lav": "LAV", "stopped": ("STOPPED", "long"), "toll": ("TOLL", "long")}, "segment", strategy)


def recency_cells(n: int = 6) -> dict[str, object]:
    """Weights n (newest) to 1: the sum over suffixes of the window counts every value as often as its weight."""
    total = "+".join(f"SUM(ROWS.WINDOW(X,{j}))" for j in range(1, n + 1))
    weight = "+".join(f"COUNT(ROWS.WINDOW(X,{j}))" for j in range(1, n + 1))
    return {"Y": f"=({total})/({weight})"}


def recency_avg_keyed(rows: DataFrame, key: str, n: int = 6) -> DataFrame:
    return SheetOperator(SheetSpec(recency_cells(n)), {"rows": InputMap(rows, {"X": "x"}, key=key)}, {"x": "X", "y": "Y"}, key).attach()


def recency_avg(rows: DataFrame, n: int = 6, slice_us: int = 6 * 3_600_000_000) -> DataFrame:
    """Without a key: slices of time, each continued from the last n - 1 rows before it, which few slices hold."""
    s = rows.select("t", "x", F.expr(f"t div {slice_us}L").alias("s"))
    last = s.withColumn("r", F.row_number().over(Window.partitionBy("s").orderBy(F.desc("t")))).filter(f"r < {n}")
    tails = last.groupBy("s").agg(F.array_sort(F.collect_list(F.struct("t", "x"))).alias("tail"))  # n - 1 rows a slice at most
    held = F.flatten(F.collect_list("tail").over(Window.orderBy("s").rowsBetween(-(n - 1), -1)))
    before = tails.withColumn("held", held).select("s", F.explode(F.slice(F.reverse("held"), 1, n - 1)).alias("z")).select("s", F.col("z.t").alias("t"), F.col("z.x").alias("x"), F.lit(False).alias("own"))
    both = s.withColumn("own", F.lit(True)).unionByName(before)
    w = Window.partitionBy("s").orderBy("t")
    past = [F.col("x"), *[F.lag("x", i).over(w) for i in range(1, n)]]
    total = sum((F.coalesce(x * (n - i), F.lit(0)) for i, x in enumerate(past)), F.lit(0))
    weight = sum((F.when(x.isNotNull(), n - i).otherwise(0) for i, x in enumerate(past)), F.lit(0))
    return both.withColumn("y", total.cast("double") / weight).filter("own").select("t", "x", "y")


def noisy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events(spark, sf_dir).select("t", F.col("user_id").alias("target"), F.col("value").cast("double").alias("z"))


def kalman(rows: DataFrame, q: float = 0.01, r: float = 4.0) -> SheetOperator:
    """Scalar filter: the state feeds back through PRE."""
    sheet = SheetSpec({
        "XP": "=PRE(X,Z,0)",
        "PP": "=PRE(P,Z,1)",
        "PN": f"=PP+{q}",
        "GAIN": f"=PN/(PN+{r})",
        "X": "=XP+GAIN*(Z-XP)",
        "P": "=(1-GAIN)*PN",
    })
    return SheetOperator(sheet, {"noisy": InputMap(rows, {"Z": "z"}, key="target")}, {"z": ("Z", "double"), "x": ("X", "double"), "p": ("P", "double"), "gain": ("GAIN", "double")}, "target")


#: An invented progressive tax table, lower bounds and rates.
BRACKETS = [(0, 0.10), (10_000, 0.12), (40_000, 0.22), (85_000, 0.24), (160_000, 0.32), (200_000, 0.35)]


def tax(rows: DataFrame, mode: str = "sum", brackets: list[tuple[int, float]] | None = None) -> SheetOperator:
    """Tax, marginal and effective rate of an income, by summing over brackets or by looking the bracket up."""
    b = brackets or BRACKETS
    table_cells: dict[str, object] = {}
    paid = 0.0
    for i, (low, rate) in enumerate(b, 1):
        if i > 1:
            paid += (low - b[i - 2][0]) * b[i - 2][1]
        table_cells |= {f"A{i}": low, f"B{i}": rate, f"C{i}": round(paid, 6)}
    n = len(b)
    parts = [f"B{i}*MAX(0,{f'MIN(INCOME,A{i + 1})' if i < n else 'INCOME'}-A{i})" for i in range(1, n + 1)]
    base = "MAX(INCOME,0)"
    marginal = f"VLOOKUP({base},A1:B{n},2)"
    formula = "=" + "+".join(parts) if mode == "sum" else f"=VLOOKUP({base},A1:C{n},3)+({base}-VLOOKUP({base},A1:C{n},1))*{marginal}"
    sheet = SheetSpec(table_cells | {"TAX": formula, "MARGINAL": f"={marginal}", "EFFECTIVE": "=IF(INCOME>0,TAX/INCOME,1/0)"})
    return SheetOperator(sheet, {"incomes": InputMap(rows, {"ID": "id", "INCOME": "income"}, time="id")}, {"id": "ID", "income": "INCOME", "tax": "TAX", "marginal": "MARGINAL", "effective": "EFFECTIVE"})


def balls(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").cast("long").alias("t"), F.col("label").alias("game"), *[F.get("embedding", F.lit(i)).cast("double").alias(c) for i, c in enumerate(("x", "y", "vx", "vy"))])


def pong(rows: DataFrame, paddle: float = 1.0) -> SheetOperator:
    """Where a ball meets the paddle's line, with bounces by reflection, and the paddle's move; parallel or receding balls keep the paddle."""
    sheet = SheetSpec({
        "DET": "=VX*(1-(-1))-VY*(1-1)",
        "HIT_T": f"=({paddle}-BX)/VX*(DET/DET)",
        "FREE_Y": "=BY+VY*HIT_T",
        "M": "=MOD(FREE_Y+1,4)",
        "FOLDED": "=IF(M<=2,M-1,3-M)",
        "COMES": "=AND(VX>0,NOT(ISERROR(FOLDED)))",
        "AIM": "=SELECT(FOLDED,COMES)",
        "WAS": "=PRE(AIM,BX,0)",
        "NOW": "=IF(ISBLANK(AIM),0,AIM)",
        "MOVE": "=NOW-WAS",
        "SHOWN_T": "=IF(COMES,HIT_T,1/0)",
        "SHOWN_Y": "=IF(COMES,FOLDED,1/0)",
    })
    return SheetOperator(sheet, {"balls": InputMap(rows, {"BX": "x", "BY": "y", "VX": "vx", "VY": "vy"}, key="game")}, {"hit_t": "SHOWN_T", "hit_y": "SHOWN_Y", "move": "MOVE"}, "game")


def temps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hours since the first of January 2024 and values."""
    hours = ((F.col("t") - 1_704_067_200_000_000).cast("decimal(18,0)") / F.lit(3_600_000_000).cast("decimal(18,0)")).cast("decimal(12,4)")
    return events(spark, sf_dir).select("t", F.col("event_type").alias("location"), hours.alias("x"), F.col("value").alias("y"))


def forecast(rows: DataFrame, n: int = 6, horizon: int = 1) -> SheetOperator:
    """Least squares over the last n rows of a location, and the line's value one horizon ahead; an error below two rows."""
    sheet = SheetSpec({
        "XX": "=X*X", "XY": "=X*Y",
        "N": f"=COUNT(ROWS.WINDOW(X,{n}))",
        "SX": f"=SUM(ROWS.WINDOW(X,{n}))", "SY": f"=SUM(ROWS.WINDOW(Y,{n}))",
        "SXX": f"=SUM(ROWS.WINDOW(XX,{n}))", "SXY": f"=SUM(ROWS.WINDOW(XY,{n}))",
        "SLOPE": "=IF(N<2,1/0,(N*1.0*SXY-SX*1.0*SY)/(N*1.0*SXX-SX*1.0*SX))",
        "INTERCEPT": "=(SY-SLOPE*SX)/N",
        "AHEAD": f"=INTERCEPT+SLOPE*(X+{horizon})",
    })
    return SheetOperator(sheet, {"temps": InputMap(rows, {"X": "x", "Y": "y"}, key="location")}, {"slope": "SLOPE", "intercept": "INTERCEPT", "forecast": "AHEAD"}, "location")


def pixels(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select(F.col("event_id").alias("id"), (F.col("event_id") % 16).alias("tile"), (-2.0 + 3.0 * (F.col("event_id") % 100) / 100.0).alias("cx"), (-1.2 + 2.4 * (F.expr("event_id div 100") % 100) / 100.0).alias("cy"))


def mandelbrot(rows: DataFrame, max_iter: int = 32, channels: int | None = None, form: str = "hof") -> DataFrame:
    """Escape iterations and colours of every pixel; the tile is the key that splits the work over channels."""
    if channels:
        rows = rows.repartition(channels, "tile")
    cx, cy = F.col("cx"), F.col("cy")
    if form == "hof":
        def step(s, _):
            x2, y2 = s["x"] * s["x"], s["y"] * s["y"]
            out = x2 + y2 > 4.0
            return F.struct(F.when(out, s["x"]).otherwise(x2 - y2 + cx).alias("x"), F.when(out, s["y"]).otherwise(2.0 * s["x"] * s["y"] + cy).alias("y"), F.when(out, s["it"]).otherwise(s["it"] + 1).alias("it"))

        start = F.struct(F.lit(0.0).alias("x"), F.lit(0.0).alias("y"), F.lit(0).alias("it"))
        it = F.aggregate(F.sequence(F.lit(1), F.lit(max_iter)), start, step)["it"]
        out = rows.withColumn("it", it)
    else:
        # cells of a row of the grid, eight iterations a projection, cut so that shared cells are not copied
        out = rows.withColumns({"_x": F.lit(0.0), "_y": F.lit(0.0), "it": F.lit(0)})
        for _ in range(max_iter):
            gone = F.col("_x") * F.col("_x") + F.col("_y") * F.col("_y") > 4.0
            cells = F.struct(F.when(gone, F.col("_x")).otherwise(F.col("_x") * F.col("_x") - F.col("_y") * F.col("_y") + cx).alias("x"), F.when(gone, F.col("_y")).otherwise(2.0 * F.col("_x") * F.col("_y") + cy).alias("y"), F.when(gone, F.col("it")).otherwise(F.col("it") + 1).alias("it"))
            out = out.withColumn("_c", F.explode(F.array(cells))).withColumns({"_x": F.col("_c.x"), "_y": F.col("_c.y"), "it": F.col("_c.it")}).drop("_c")
    return out.select("id", "tile", "it", (F.col("it") * 8 % 256).alias("r"), (F.col("it") * 5 % 256).alias("g"), (F.col("it") * 3 % 256).alias("b"))


def conv_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Previous role by PRE, and the running length of a conversation."""
    c = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("t"), "conv_id", "turn", "role", F.length("text").alias("len"))
    sheet = SheetSpec({"PREV": '=PRE(ROLE,ROLE,"none")', "TOTAL": "=PRE(TOTAL,LEN,0)+LEN"})
    op = SheetOperator(sheet, {"turns": InputMap(c, {"ROLE": "role", "LEN": "len", "TURN": "turn"}, key="conv_id")}, {"turn": ("TURN", "long"), "prev_role": ("PREV", "string"), "total_len": ("TOTAL", "long")}, "conv_id")
    return op.attach()


def occupancy(rows: DataFrame, key: str, width: object) -> DataFrame:
    """Mean number of window elements at the ticks of each key."""
    from ..operators.windows import win_totals

    return win_totals(rows, {"w": F.lit(1).cast("long")}, width, [key]).groupBy(key).agg(F.avg("w").alias("mean_w"), F.max("w").alias("max_w"), F.count(F.lit(1)).alias("n"))


