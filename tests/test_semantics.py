"""Denotation, incremental instance and Spark lowering must agree, ticks included."""

import random

import pytest
from pyspark.sql import functions as F

from cellstream.functions.formula import SheetError
from cellstream.operators.sheet_operator import InputMap, SheetOperator
from cellstream.plans.semantics import Denotation, Err, Interpreter, OrderTree, SheetInstance
from cellstream.plans.sheet import InputCell, SheetSpec, build_ir

S = 1_000_000
SHEETS = {
    "vwap": ({"PV": "=A*B", "X": "=SUM(WINDOW(PV,4))/SUM(WINDOW(B,4))", "Y": "=Q<X"}, ["X", "Y"]),
    "any": ({"X": '=SUM(WINDOW(A,4,"any"))', "Y": '=COUNT(WINDOW(A,4,"any"))'}, ["X", "Y"]),
    "trigger": ({"X": "=SUM(WINDOW(A,6,Q))", "Y": "=AVERAGE(WINDOW(A,6,Q))"}, ["X", "Y"]),
    "order": ({"X": "=LARGE(WINDOW(A,7),2)", "Y": "=MATCH(Q,WINDOW(A,7),0)", "Z": "=INDEX(WINDOW(A,7),2)", "U": "=COUNTIF(WINDOW(A,7),3)", "V": "=COUNTIF(WINDOW(A,7),Q)"}, ["X", "Y", "Z", "U", "V"]),
    "select": ({"C": "=A>4", "X": "=SELECT(A,C)", "Y": "=SELECT(Q,C)"}, ["X", "Y"]),
    "pre": ({"X": "=PRE(A,Q,-1)", "Y": "=PRE(A,A,-1)", "Z": "=PRE(Q,A,-2)"}, ["X", "Y", "Z"]),
    "absent": ({"X": "=SUM(A,Q)", "Y": "=IF(ISBLANK(Q),-5,Q-A)", "Z": "=IFERROR(A/(Q-3),9)"}, ["X", "Y", "Z"]),
    "rows": ({"X": "=SUM(ROWS.WINDOW(A,3))", "Y": "=MAX(WINDOW(A,5))", "Z": "=MIN(WINDOW(A,5))"}, ["X", "Y", "Z"]),
    "feedback": ({"X": "=0.5*PRE(X,A,0)+A", "Y": "=PRE(Z,Q,1)", "Z": "=PRE(Y,Q,2)"}, ["X", "Y"]),
}
INPUTS = {"A": InputCell("tr", "a"), "B": InputCell("tr", "b"), "Q": InputCell("qu", "q")}


def random_rows(seed, n=60):
    r, t, rows = random.Random(seed), 0, []
    for _ in range(n):
        t += r.randint(1, 3) * S // r.choice([1, 2])
        if r.random() < 0.6:
            rows.append((t, r.choice("xy"), "tr", {"A": r.randint(1, 6), "B": r.randint(1, 4)}))
        else:
            rows.append((t, r.choice("xy"), "qu", {"Q": r.randint(1, 6)}))
    return rows


def plain(v):
    return None if isinstance(v, Err) else float(v) if isinstance(v, (int, float)) and not isinstance(v, bool) else v


@pytest.mark.parametrize("name", SHEETS)
def test_instance_equals_denotation(name):
    cells, outputs = SHEETS[name]
    ir = build_ir(SheetSpec(cells), INPUTS, outputs)
    for seed in range(4):
        rows = [(t, s, v) for t, _, s, v in random_rows(seed)]
        d = Denotation(ir, rows)
        for t, values, ticks in Interpreter(ir).run(rows, outputs):
            for c, v, tick in zip(outputs, values, ticks, strict=True):
                assert tick == (t in d.ticks(c)), (c, t)
                w = d.value(c, t)
                assert v == w or plain(v) == pytest.approx(plain(w)), (c, t, v, w)


@pytest.mark.parametrize("strategy", ["auto", "frame", "delta"])
@pytest.mark.parametrize("name", SHEETS)
def test_lowering_equals_denotation(spark, name, strategy):
    cells, outputs = SHEETS[name]
    rows = random_rows(11)
    trades = spark.createDataFrame([(t, k, v["A"], v["B"]) for t, k, s, v in rows if s == "tr"], "t long, k string, a int, b int")
    quotes = spark.createDataFrame([(t, k, v["Q"]) for t, k, s, v in rows if s == "qu"], "t long, k string, q int")
    op = SheetOperator(SheetSpec(cells), {"tr": InputMap(trades, {"A": "a", "B": "b"}, key="k"), "qu": InputMap(quotes, {"Q": "q"}, key="k")}, {c.lower(): c for c in outputs}, "k", strategy, with_ticks=True)
    got = {(r["k"], r["t"]): r for r in op.attach().collect()}
    ir = build_ir(SheetSpec(cells), INPUTS, outputs)
    for k in "xy":
        own = [(t, s, v) for t, g, s, v in rows if g == k]
        d = Denotation(ir, own)
        for t, _, _ in own:
            live = any(t in d.ticks(c) for c in outputs)
            assert ((k, t) in got) == live
            for c in outputs if live else []:
                assert got[k, t][f"t_{c.lower()}"] == (t in d.ticks(c)), (c, t)
                want, have = plain(d.value(c, t)), got[k, t][c.lower()]
                assert (have is None) == (want is None), (c, t, have, want)
                assert want is None or plain(have) == pytest.approx(want), (c, t)


def test_half_open_window():
    ir = build_ir(SheetSpec({"X": "=SUM(WINDOW(PV,300))/SUM(WINDOW(V,300))", "PV": "=P*V"}), {"P": InputCell("s", "p"), "V": InputCell("s", "v")}, ["X"])
    rows = [(0, "s", {"P": 10, "V": 1}), (100 * S, "s", {"P": 20, "V": 3}), (300 * S, "s", {"P": 40, "V": 1})]
    assert [v[0] for _, v, _ in Interpreter(ir).run(rows, ["X"])] == [10, 17.5, 25]


def test_aggregate_fixture():
    cells = {"N": "=COUNT(WINDOW(A,4))", "F": "=COUNTIF(WINDOW(A,4),5)", "M": "=MATCH(5,WINDOW(A,4),0)", "M7": "=MATCH(7,WINDOW(A,4),0)", "L": "=LARGE(WINDOW(A,4),1)", "I": "=INDEX(WINDOW(A,4),1)", "S": "=SUM(WINDOW(A,4))"}
    ir = build_ir(SheetSpec(cells), {"A": InputCell("s", "a")}, list(cells))
    rows = [(t * S, "s", {"A": a}) for t, a in ((1, 5), (2, 7), (4, 5), (6, 9))]
    out = [dict(zip(cells, v, strict=True)) for _, v, _ in Interpreter(ir).run(rows, list(cells))]
    assert out[2] | {} == {"N": 3, "F": 2, "M": 1, "M7": 2, "L": 7, "I": 5, "S": 17}
    assert out[3] == {"N": 2, "F": 1, "M": 1, "M7": Err("#N/A"), "L": 9, "I": 5, "S": 14}


def test_instance_protocol_and_state_bound():
    ir = build_ir(SheetSpec({"X": "=PRE(X,A,0)+1"}), {"A": InputCell("s", "a")}, ["X"])
    one = SheetInstance(ir)
    for t in (1, 2, 3):
        one.set("s", {"A": 5})
        one.compute(t)
        assert one.get("X") == (t, True) and one.get("X") == (t, False)
    from cellstream.plans.passes import state_bound

    assert one.stored() <= state_bound(ir)


def test_order_tree_costs_logarithm():
    costs = {}
    for w in (128, 1024, 8192):
        tree, r = OrderTree(), random.Random(2)
        held = [r.random() for _ in range(w)]
        for x in held:
            tree.insert(x)
        tree.ops = 0
        for x in held[:200]:
            tree.remove(x)
            tree.insert(x)
            tree.kth(w // 2)
        assert tree.kth(7) == sorted(held)[6]
        costs[w] = tree.ops / 200
    assert costs[8192] < 4 * costs[128]  # 64 times the window


def test_one_exchange(spark):
    from cellstream import metrics

    trades = spark.createDataFrame([(1, "x", 1, 1)], "t long, k string, a int, b int")
    op = SheetOperator(SheetSpec(SHEETS["vwap"][0] | {"Y": "=X+1"}), {"tr": InputMap(trades, {"A": "a", "B": "b"}, key="k")}, {"x": "X", "y": "Y"}, "k")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        assert metrics.plan(op.attach())["Exchange"] == 1
        op.order = True
        assert metrics.plan(op.attach())["Exchange"] == 2
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")


def test_debug_filter_reaches_the_scan(spark, tmp_path):
    spark.range(100).select(F.col("id").alias("t"), (F.col("id") % 3).cast("string").alias("k"), F.col("id").alias("a")).write.parquet(str(tmp_path / "x"))
    df = spark.read.parquet(str(tmp_path / "x"))
    op = SheetOperator(SheetSpec({"X": "=SUM(WINDOW(A,5))"}), {"tr": InputMap(df, {"A": "a"}, key="k")}, {"x": "X"}, "k")
    text = op.debug_view("1")._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(k,1)" in text


def test_streaming_equals_batch_however_split(spark, tmp_path):
    from cellstream.sources.files import replay
    from cellstream.streaming.processor import attach_stream, run_files

    rows = [(t, k, v["A"], v["B"]) for t, k, s, v in random_rows(5, 80) if s == "tr"]
    df = spark.createDataFrame(rows, "t long, k string, a long, b long")
    cells, _ = SHEETS["feedback"]
    make = lambda d: SheetOperator(SheetSpec({"X": cells["X"]}), {"tr": InputMap(d, {"A": "a"}, key="k")}, {"x": ("X", "double")}, "k")
    want = sorted(tuple(r) for r in make(df).attach().collect())
    for batches in (1, 3):
        src, out = str(tmp_path / f"in{batches}"), str(tmp_path / f"out{batches}")
        replay(df, "t", src, batches)
        stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 100).parquet(src)
        run_files(attach_stream(make(stream), with_late=True), out, str(tmp_path / f"c{batches}"), str(tmp_path / f"late{batches}"))
        assert sorted(tuple(r) for r in spark.read.parquet(out).collect()) == want


def test_late_rows_are_split_and_logged(spark):
    from cellstream.operators.timeman import split_late

    df = spark.createDataFrame([(1, 1), (5, 5), (6, 4), (20, 20), (21, 7)], "arrival long, t long")
    kept, late = split_late(df, "arrival", "t", 5)
    assert sorted(r["t"] for r in kept.collect()) == [1, 4, 5, 20] and [r["t"] for r in late.collect()] == [7]


def test_merge_queues():
    from cellstream.operators.merge import MergeQueues

    m = MergeQueues(2)
    assert m.push(0, 1) == [] and [t for t, _ in m.push(1, 2)] == [1]
    assert [t for t, _ in m.push(0, 4)] == [2]
    assert [t for t, _ in m.flush()] == [4]


def test_empty_inputs(spark):
    empty = spark.createDataFrame([], "t long, k string, a int, b int")
    op = SheetOperator(SheetSpec(SHEETS["vwap"][0] | {"Y": "=X+1"}), {"tr": InputMap(empty, {"A": "a", "B": "b"}, key="k")}, {"x": "X", "y": "Y"}, "k")
    assert op.attach().count() == 0


def test_planted_violations_are_found(spark):
    from cellstream.operators import merge, timeman

    df = spark.createDataFrame([(1, "a", 1), (2, "a", 2), (2, "b", 3), (3, "b", 4)], "t long, k string, x long")
    assert [(r["t"], r["n"]) for r in merge.order_violations(df).collect()] == [(2, 2)]
    assert [r["t"] for r in merge.isolation_violations(df, "k").collect()] == [2]
    edited = df.withColumn("x", F.when(F.col("t") == 3, 9).otherwise(F.col("x")))
    assert merge.spatial_difference(df, edited, "k", "a").count() == 2 and merge.spatial_difference(df, edited, "k", "b").count() == 0
    assert merge.check_incremental(lambda d: d.select("t", "x"), df, "t", 2).count() == 0
    assert merge.check_incremental(lambda d: d.groupBy().agg(F.max("t").alias("t"), F.max("x").alias("x")), df, "t", 2).count() == 1
    with pytest.raises(ValueError):
        timeman.UniversalTime("assert").apply(df, "t")
    assert timeman.UniversalTime("assert").apply(df.filter("k = 'a'"), "t")[0].count() == 2
    assert timeman.UniversalTime("inject", tie_break=["k"]).apply(df.withColumn("t", F.col("t") * 1000), "t")[0].select("t").distinct().count() == 4


def test_affine_scan_is_linear_and_right(spark):
    import random

    from cellstream.operators.recurrence import affine_scan

    r = random.Random(6)
    rows = [(t, k, r.uniform(-1, 1), r.uniform(-5, 5), None if t % 3 else t) for k in ("a", "b") for t in sorted(r.sample(range(200_000), 9000))]
    got = {(x["k"], x["t"]): x for x in affine_scan(spark.createDataFrame(rows, "t long, k string, a double, b double, other long"), "a", "b", 2.0, ["k"], "x", 70_000).collect()}
    for k in ("a", "b"):
        x = 2.0
        for t, _, a, b, other in (row for row in rows if row[1] == k):
            x = a * x + b
            assert got[k, t]["x"] == pytest.approx(x, abs=1e-9) and got[k, t]["other"] == other
    assert len(got) == len(rows)


def test_streams_take_punctuation_ticks_and_late_rows(spark, tmp_path):
    from cellstream.sources.files import replay
    from cellstream.streaming.processor import run_files

    rows = [(t, ("u", "v")[t % 2], t * 1.5, t % 5 == 0) for t in range(1, 60)]
    df = spark.createDataFrame(rows, "t long, k string, x double, go boolean")

    def make(d, **options):
        inputs = {"e": InputMap(d.filter("not go"), {"X": "x"}, key="k"), "p": InputMap(d.filter("go"), {"GO": "go"}, key="k")}
        return SheetOperator(SheetSpec({"S": '=SUM(WINDOW(X,20))', "G": "=GO"}), inputs, {"s": ("S", "double"), "g": ("G", "boolean")}, "k", with_ticks=True, **options)

    for options in ({"fire": "punctuation", "punct": "p"}, {}):
        want = sorted(tuple(r) for r in make(df, **options).attach().collect())
        for batches in (1, 4):
            at = f"{len(options)}-{batches}"
            src, out = str(tmp_path / f"in{at}"), str(tmp_path / f"out{at}")
            replay(df, "t", src, batches)
            stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 100).parquet(src)
            run_files(make(stream, **options, with_late=True).attach(), out, str(tmp_path / f"c{at}"), str(tmp_path / f"late{at}"))
            assert sorted(tuple(r) for r in spark.read.parquet(out).collect()) == want
    with pytest.raises(SheetError):
        make(stream, order=True)
    with pytest.raises(SheetError):
        make(df, fire="punctuation", punct="nothing")


def test_sheet_measures_are_as_published_in_the_readme(spark):
    from cellstream import entries

    got = {r["workload"]: (r["cells"], r["expressions"]) for r in entries.QUERIES["sheet_measures"](spark, "/root/testdata/sf0.001").collect()}
    assert len(got) == 8 and got["vwap"] == (9, 7) and all(c > 0 and e > 0 for c, e in got.values())


def test_current_key_follows_the_last_keyed_row(spark):
    a = spark.createDataFrame([(2, "x", 1), (9, "y", 2)], "t long, k string, v int")
    b = spark.createDataFrame([(1, 10), (3, 20), (8, 30), (10, 40)], "t long, w int")
    inputs = {"a": InputMap(a, {"A": "v"}, key="k"), "b": InputMap(b, {"B": "w"})}
    make = lambda **o: SheetOperator(SheetSpec({"S": "=SUM(A,B)"}), inputs, {"s": ("S", "long")}, "k", **o)
    for width in (1, 4, 100):
        got = {(r["t"], r["k"], r["s"]) for r in make(key_mode="current", key_slice=width).attach().collect()}
        assert got == {(1, None, 10), (2, "x", 1), (3, "x", 21), (8, "x", 31), (9, "y", 2), (10, "y", 42)}
    with pytest.raises(SheetError):
        make()
    with pytest.raises(SheetError):
        make(key_mode="nearest")


def test_sketches_stay_near_the_exact_values(spark):
    from cellstream import entries

    got = {r["event_type"]: r for r in entries.QUERIES["sketched_types"](spark, "/root/testdata/sf0.001").collect()}
    medians = {r["event_type"]: r["p50"] for r in entries.QUERIES["exact_percentiles"](spark, "/root/testdata/sf0.001").collect()}
    users = {r["event_type"]: r["n"] for r in entries.events(spark, "/root/testdata/sf0.001").select("event_type", "user_id").distinct().groupBy("event_type").count().withColumnRenamed("count", "n").collect()}
    assert set(got) == set(users)
    for kind, r in got.items():
        assert abs(r["users"] - users[kind]) <= 0.15 * users[kind]
        assert r["p50"] == medians[kind]
