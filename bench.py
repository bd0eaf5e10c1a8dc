"""Headline queries on local cores: one JSON line.

BENCH_SF_DIR names the tables, BENCH_CPUS the cores.  Besides the seconds of every query
the line has the measures that the engine is compared by: throughput of each workload as
a sheet and by hand (thousand tuples a second), their ratio and its geometric mean, the
speed-up of incremental over plain windows with the mean occupancy, and the speed-up of
the pixel workload with channels.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    reps = int(os.environ.get("BENCH_REPS", "3"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from cellstream import entries, metrics
    from cellstream.baselines import handwritten as hand
    from cellstream.operators.windows import win_sum
    from cellstream.sources.files import events, table
    from cellstream.workloads import sheets

    named = entries.queries()
    seconds: dict[str, float] = {}

    def timed(name, make):
        seconds[name] = round(statistics.fmean(metrics.seconds(make, reps)), 4)
        return seconds[name]

    for name in ("vwap_bargain", "vwap_7d", "verbose_lang_topk", "road_toll_scaled", "recency_avg", "kalman", "kalman_scan", "tax", "pong", "forecast", "win_match_exact", "win_large_k", "istream_unique", "win_sum_unkeyed", "punctuation_fire"):
        timed(name, lambda name=name: named[name](spark, sf))

    tr, qu = sheets.trades_and_quotes(spark, sf)
    tw, rep, noisy, balls, temps = sheets.tweets(spark, sf), sheets.reports(spark, sf), sheets.noisy(spark, sf), sheets.balls(spark, sf), sheets.temps(spark, sf)
    ev = events(spark, sf)
    xs = ev.select("t", "user_id", F.col("value").alias("x"))
    inc = table(spark, sf, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").cast("decimal(18,2)").alias("income"))
    n_ev, n_tw, n_balls, n_inc = ev.count(), tw.count(), balls.count(), inc.count()
    pairs = {
        "vwap": (lambda: sheets.vwap(tr, qu).attach(), lambda: hand.vwap(tr, qu), n_ev),
        "verbose_lang": (lambda: sheets.verbose_lang(tw).attach(), lambda: hand.verbose_lang(tw), n_tw),
        "road_toll": (lambda: sheets.road_toll(rep).attach(), lambda: hand.road_toll(rep), n_ev),
        "recency_avg": (lambda: sheets.recency_avg_keyed(xs, "user_id"), lambda: hand.recency_avg(xs, "user_id"), n_ev),
        "kalman": (lambda: sheets.kalman(noisy).attach(), lambda: hand.kalman(noisy), n_ev),
        "tax": (lambda: sheets.tax(inc).attach(), lambda: hand.tax(inc), n_inc),
        "pong": (lambda: sheets.pong(balls).attach(), lambda: hand.pong(balls), n_balls),
        "forecast": (lambda: sheets.forecast(temps).attach(), lambda: hand.forecast(temps), n_ev),
    }
    workloads, ratios = {}, []
    for name, (sheet, other, n) in pairs.items():
        a, b = metrics.throughput(sheet, n, reps), metrics.throughput(other, n, reps)
        ratios.append(a / b)
        workloads[name] = {"sheet_ktps": round(a, 2), "hand_ktps": round(b, 2), "ratio": round(a / b, 3)}

    incremental = {}
    for width in ("5 minutes", "6 hours", "1 day", "7 days"):
        w = sheets.occupancy(ev, "event_type", width).agg(F.avg("mean_w")).first()[0]
        fast, slow = (statistics.fmean(metrics.seconds(lambda s=s, width=width: win_sum(ev, "value", width, ["event_type"], strategy=s), 1, warm=int(s == "delta"))) for s in ("delta", "anew"))
        incremental[width] = {"mean_occupancy": round(w, 1), "delta_sec": round(fast, 3), "frame_sec": round(slow, 3), "speedup": round(slow / fast, 2)}
    px = sheets.pixels(spark, sf)
    channels = {n: statistics.fmean(metrics.seconds(lambda n=n: sheets.mandelbrot(px, 200, channels=n), 1)) for n in (1, 2, 4)}
    begun = time.time()
    total = round(sum(seconds.values()), 3)
    print(json.dumps({
        "metric": "total_query_seconds", "value": total, "unit": "sec", "queries": seconds, "sf": Path(sf).name.removeprefix("sf"), "workloads": workloads,
        "geomean_ratio": round(metrics.geomean(ratios), 3), "incremental": incremental, "channel_speedup": {str(n): round(channels[1] / s, 2) for n, s in channels.items()}, "ended": int(begun),
    }))
    spark.stop()


if __name__ == "__main__":
    main()
