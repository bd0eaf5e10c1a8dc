"""Rows of a key that share a time: all lie in each other's windows, as in SQL's range frames."""

import duckdb
import pytest

from cellstream import entries

COPIES = 3


def norm(v):
    return v + 0.0 if isinstance(v, float) else v  # minus zero is zero


@pytest.fixture(scope="module")
def copied(tmp_path_factory):
    """A few events, each three times at one time, with shifted ids."""
    d = tmp_path_factory.mktemp("equal_times")
    src = "/root/testdata/sf0.001/events.parquet"
    duckdb.sql(f"copy (select event_id + i * 1000000 as event_id, ts, user_id, event_type, value, props from '{src}', range({COPIES}) r(i) where event_id < 400) to '{d}/events.parquet' (format parquet)")
    return str(d)


def differences(spark, copied, name, columns=None):
    """Rows that only the query or only its SQL has, as counted multisets."""
    df = entries.QUERIES[name](spark, copied)
    columns = columns or sorted(df.columns)
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{copied}/events.parquet'")
    got = sorted(str([norm(x) for x in r]) for r in df.select(*columns).collect())
    want = sorted(str([norm(x) for x in r]) for r in con.sql(f"select {', '.join(columns)} from ({entries.ORACLES[name]})").fetchall())
    assert len(got) == len(want)
    return [(a, b) for a, b in zip(got, want, strict=True) if a != b]


@pytest.mark.parametrize("name", ["win_count", "win_sum", "win_avg", "win_sum_sliced", "win_sum_unkeyed", "win_countif_const", "win_countif_cell", "win_moments", "occupancy"])
def test_window_totals_hold_all_rows_of_a_time(spark, copied, name):
    assert not differences(spark, copied, name)


def test_last_of_a_window_counts_rows_of_its_time(spark):
    from cellstream.operators import windows

    df = spark.createDataFrame([("a", 1, 5), ("a", 2, 7), ("a", 2, 7), ("a", 3, 9)], "k string, t long, v int")
    out = windows.win_index(df, "v", 10_000_000, ["k"], -1).collect()
    assert sorted((r["t"], r["win_index"]) for r in out) == [(1, 5), (2, 7), (2, 7), (3, 9)]
    out = windows.win_index(df, "v", 10_000_000, ["k"], -3).collect()
    assert sorted((r["t"], r["win_index"]) for r in out if r["win_index"] is not None) == [(2, 5), (2, 5), (3, 7)]


@pytest.mark.parametrize("name", ["road_toll", "road_toll_scaled", "hand_road_toll", "win_any_trigger", "hand_vwap", "verbose_lang_avg"])
def test_sheet_windows_hold_all_rows_of_a_time(spark, copied, name):
    if name != "verbose_lang_avg":
        assert not differences(spark, copied, name)
        return
    from cellstream.workloads import sheets

    rows = spark.createDataFrame([(1, "de", 10), (1, "de", 20), (2, "de", 60), (1, "en", 7)], "t long, lang string, len int")
    assert sorted((r["t"], r["avg_len"]) for r in sheets.verbose_lang(rows).attach().collect()) == [(1, 7.0), (1, 15.0), (1, 15.0), (2, 30.0)]


def test_rounding_is_that_of_the_sql(spark):
    got = entries._rounded(spark.createDataFrame([(3906.5025 / 120,), (-3906.5025 / 120,), (32.5541875,), (None,)], "x double"), "x").collect()
    want = duckdb.sql("select round(x, 6) from (values (3906.5025::double / 120), (-3906.5025::double / 120), (32.5541875::double), (null)) v(x)").fetchall()
    assert [r["x"] for r in got] == [r[0] for r in want]


def sliding(df) -> bool:
    """Whether the plan has a frame of a width, which Spark works out anew for every row."""
    return "specifiedwindowframe(RangeFrame, -" in df._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("name", ["win_min_max", "win_sum_frame", "win_sum_collect", "slow_window_sum", "win_large_collect", "win_large_k", "win_median", "road_toll_frame", "vwap_7d_frame"])
def test_windows_by_blocks(spark, copied, name):
    assert not sliding(entries.QUERIES[name](spark, copied))
    assert not differences(spark, copied, name)


def test_join_of_streams_meets_rows_of_an_hour(spark, copied, monkeypatch):
    monkeypatch.setattr(entries, "_streamed", lambda df: df)
    plan = entries.QUERIES["stream_join"](spark, copied)._jdf.queryExecution().analyzed().toString()
    assert "(hour" in plan and "= trade_hour" in plan
    monkeypatch.undo()
    assert not differences(spark, copied, "stream_join")


@pytest.fixture(scope="module")
def mixed(tmp_path_factory):
    """A few events, each eight times at one time, as six trades and two quotes of several sellers."""
    d = tmp_path_factory.mktemp("mixed_times")
    src = "/root/testdata/sf0.001/events.parquet"
    duckdb.sql(f"copy (select event_id + i * 1000001 as event_id, ts, user_id + i * 1500 as user_id, event_type, value + i as value, props from '{src}', range(8) r(i) where event_id < 200) to '{d}/events.parquet' (format parquet)")
    return str(d)


def completed(name):
    """The SQL with its open orders completed: trades before quotes, then by values.  Its answer is one of those that the SQL allows."""
    sql = entries.ORACLES[name]
    if name == "current_key":
        return sql.replace("over (order by t rows", "over (order by t, own is null, own rows").replace("order by t rows", "order by t, a is null, a nulls first, b nulls first rows")
    return sql.replace("order by t rows", "order by t, side desc, price nulls first, vol nulls first, quote nulls first, seller nulls first rows")


def test_stream_loses_no_row_of_a_time(spark, copied, mixed, monkeypatch):
    assert not differences(spark, copied, "stream_vwap")
    monkeypatch.setitem(entries.ORACLES, "stream_vwap", completed("stream_vwap"))
    assert not differences(spark, mixed, "stream_vwap")


def test_rows_of_a_time_in_later_batches_are_not_late(spark, tmp_path):
    from cellstream.operators.sheet_operator import InputMap, SheetOperator
    from cellstream.plans.sheet import SheetSpec
    from cellstream.streaming.processor import run_files

    src, out = str(tmp_path / "in"), str(tmp_path / "out")
    batches = [[(1, "a", 1), (2, "a", 10), (2, "a", 20)], [(2, "a", 30), (1, "a", 9), (3, "a", 5)]]
    for n, rows in enumerate(batches):
        spark.createDataFrame(rows, "t long, k string, x long").coalesce(1).write.mode("append").parquet(src)
        stream = spark.readStream.schema("t long, k string, x long").parquet(src)
        op = SheetOperator(SheetSpec({"S": "=SUM(WINDOW(X,100))"}), {"e": InputMap(stream, {"X": "x"}, key="k")}, {"s": ("S", "long")}, "k", with_late=True)
        run_files(op.attach(), out, str(tmp_path / "state"), str(tmp_path / "late"))
        got = sorted((r["t"], r["s"]) for r in spark.read.parquet(out).collect())
        assert got == [[(1, 1), (2, 31), (2, 31)], [(1, 1), (2, 31), (2, 31), (2, 61), (3, 66)]][n]
    assert [r["t"] for r in spark.read.parquet(str(tmp_path / "late")).collect()] == [1]


def test_instance_reads_a_stale_window_before_it_ticks():
    from cellstream.plans.semantics import SheetInstance
    from cellstream.plans.sheet import InputCell, SheetSpec, build_ir

    ir = build_ir(SheetSpec({"L": "=LARGE(WINDOW(A,10),K)"}), {"A": InputCell("a", "A"), "K": InputCell("k", "K")}, ["L"])
    one = SheetInstance(ir)
    one.compute_peers(1, [("a", {"A": 5}), ("k", {"K": 1})], ["L"])
    got = one.compute_peers(2, [("k", {"K": 1}), ("a", {"A": 9}), ("a", {"A": 7}), ("k", {"K": 2})], ["L"])
    assert [v for v, _ in got] == [[5], [9], [9], [7]]
    assert one.compute_peers(11, [("k", {"K": 2}), ("a", {"A": 1})], ["L"])[1][0] == [7]


def test_hand_vwap_takes_rows_of_a_time_in_one_order(spark, mixed, monkeypatch):
    monkeypatch.setitem(entries.ORACLES, "hand_vwap", completed("hand_vwap"))
    assert not differences(spark, mixed, "hand_vwap")


@pytest.mark.parametrize("name", ["win_any_trigger", "vwap_7d_frame", "vwap_bargain"])
@pytest.mark.parametrize("first", [True, False])
def test_sheets_take_rows_of_a_time_in_one_order(spark, mixed, monkeypatch, tmp_path, name, first):
    """However the rows lie in the file."""
    duckdb.sql(f"copy (select * from '{mixed}/events.parquet' order by event_id {'asc' if first else 'desc'}) to '{tmp_path}/events.parquet' (format parquet)")
    monkeypatch.setitem(entries.ORACLES, name, completed(name))
    assert not differences(spark, str(tmp_path), name)


@pytest.mark.parametrize("keys", [["x", "y"], ["y", "x"]])
def test_current_key_is_the_same_in_and_after_a_slice(spark, keys):
    """Two keys at one time: rows after it follow one of them, whichever slice they are in."""
    from cellstream.operators.sheet_operator import InputMap, SheetOperator
    from cellstream.plans.sheet import SheetSpec

    a = spark.createDataFrame([(5, k, 1) for k in keys], "t long, k string, v int").coalesce(1)
    b = spark.createDataFrame([(5, 1), (6, 10), (12, 20), (25, 30)], "t long, w int")
    op = SheetOperator(SheetSpec({"S": "=SUM(A,B)"}), {"a": InputMap(a, {"A": "v"}, key="k"), "b": InputMap(b, {"B": "w"})}, {"s": ("S", "long")}, "k", key_mode="current", key_slice=10)
    assert sorted((r["t"], r["k"], r["s"]) for r in op.attach().collect()) == [(5, "x", 1), (5, "y", 1), (5, "y", 2), (6, "y", 11), (12, "y", 21), (25, "y", 31)]


def test_current_key_takes_rows_of_a_time_in_one_order(spark, mixed, monkeypatch, tmp_path):
    duckdb.sql(f"copy (select * from '{mixed}/events.parquet' order by event_id desc) to '{tmp_path}/events.parquet' (format parquet)")
    monkeypatch.setitem(entries.ORACLES, "current_key", completed("current_key"))
    assert not differences(spark, str(tmp_path), "current_key")


@pytest.mark.parametrize("name", ["vwap_7d_frame", "vwap_7d"])
def test_windows_of_cells_of_two_levels_share_one_pass(spark, copied, name):
    assert entries.QUERIES[name](spark, copied)._jdf.queryExecution().optimizedPlan().toString().count("Generate explode") == 1
