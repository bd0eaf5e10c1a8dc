from cellstream import surface
from cellstream.operators.sheet_operator import InputMap, SheetOperator
from cellstream.plans.sheet import SheetSpec


def test_sql_over_a_sheet_and_the_table_function(spark):
    df = spark.createDataFrame([(1, "a", 2.0), (2, "b", 3.0), (3, "a", 5.0), (9_000_000, "a", 1.0)], "t long, k string, v double")
    df.createOrReplaceTempView("rows_in")
    op = SheetOperator(SheetSpec({"X": "=SUM(WINDOW(V,5))"}), {"i": InputMap(df, {"V": "v"}, key="k")}, {"x": "X"}, "k")
    want = {(1, 2.0), (2, 3.0), (3, 7.0), (9_000_000, 1.0)}
    assert {(r["t"], r["x"]) for r in surface.sql(spark, "select t, x from s", s=op).collect()} == want
    surface.register(spark)
    out = spark.sql("""select * from run_sheet(table(rows_in) partition by (k) order by (t), '{"X": "=SUM(WINDOW(V,5))"}', '["X"]')""")
    assert {(r["t"], r["X"]) for r in out.collect()} == want


def test_auto_operator_and_two_sheets_in_a_row(spark):
    from cellstream.operators.sheet_operator import run_pipeline

    df = spark.createDataFrame([(1, 2), (2, 3)], "t long, A int")
    first = SheetOperator.auto(SheetSpec({"B": "=A*2"}), df, ["B"])
    out = run_pipeline(first, lambda d: SheetOperator.auto(SheetSpec({"C": "=B+1"}), d, ["C"]))
    assert sorted((r["t"], r["C"]) for r in out.collect()) == [(1, 5), (2, 7)]
