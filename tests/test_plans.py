from pyspark.sql import functions as F

from lingsum.functions import vocabulary as V
from lingsum.operators import translate as T
from lingsum.plans.explain import explain_facts
from lingsum.queries import views as v


def test_cells_need_one_shuffle_and_no_python(spark, sf):
    facts = explain_facts(T.cells_of(v.cb(spark, sf), v.CB))
    assert facts["exchanges"] == 1 and facts["python"] == 0
    assert any("c_mktsegment" in r and "c_name" not in r for r in facts["read"])


def test_label_filter_reaches_the_scan(spark, sf):
    low, _ = v.BALANCE.label_range("wealthy")
    facts = explain_facts(v.t(spark, sf, "customer").where(F.col("c_acctbal") > low).select("c_custkey"))
    assert any("GreaterThan(c_acctbal" in p for p in facts["pushed"])


def test_vocabulary_round_trip_and_checks():
    bk = {"balance": v.BALANCE, "priority": v.PRIORITY}
    assert V.from_json(V.to_json(bk)) == bk
    assert not V.validate(bk)
    assert V.validate({"x": V.Variable("x", (V.Trapezoid("a", 0, 1, 0.5, 2),))})


def test_null_policies(spark):
    d = spark.createDataFrame([(None,), (1e9,), (0.0,)], "balance double")
    var = V.Variable("balance", v.BALANCE.terms, -1000.0, 10000.0)
    sizes = lambda p: [len(r[0]) for r in d.select(T.cook_value(F.col("balance"), var, null_policy=p, check_range=True)).collect()]
    assert sizes("drop") == [0, 1, 2] and sizes("vague") == [5, 1, 2] and sizes("unknown") == [1, 1, 2]


def test_cost_constants(spark):
    from lingsum.operators import cost as C

    row = spark.range(1).select(C.tree_nodes(F.lit(6.0), F.lit(7.0)), C.space_kb(F.lit(6.0), F.lit(7.0)), C.message_bytes(F.lit(11)), C.message_bytes(F.lit(70)), C.depth(F.lit(6.0), F.lit(250000.0))).first()
    assert row[0] == 335_923 and row[1] == 1_007_769 and row[2] == 1_220 and row[3] == 2_400 and abs(row[4] - 6.937) < 1e-3


def test_line_items_are_dealt_out_by_order_not_by_customer(spark, sf):
    """With tables too large to send to every task, orders meet their customers before the line items come in."""
    import re

    held = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        text = v.w1b(spark, sf)._jdf.queryExecution().simpleString().split("\n")
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", held)
    depth = [re.match(r"[\s:+\-]*", line).end() for line in text]
    at = next(i for i, line in enumerate(text) if "hashpartitioning(o_custkey" in line)
    below = next((i for i in range(at + 1, len(text)) if depth[i] <= depth[at]), len(text))
    assert any("o_custkey" in line for line in text[at + 1 : below]) and not any("l_orderkey" in line for line in text[at + 1 : below])


def test_whole_numbers_are_found_among_labels_as_numbers(spark):
    d = spark.createDataFrame([(3, "3"), (-1, "-1"), (7, "7"), (None, None)], "n int, s string")
    for labels in (("-1", "0", "3"), ("03", "3"), ("x", "7", "3")):
        x = V.Nominal("n", labels)
        rows = d.select(x.position(F.col("n"), True), x.position(F.col("n")), x.position(F.col("s"))).collect()
        assert all(r[0] == r[1] == r[2] for r in rows)
    plan = lambda col: T.cells_from_cooked(d.select(F.col(col).alias("n")), {"n": V.Nominal("n", ("-1", "0", "3"))})._jdf.queryExecution().simpleString()
    assert " as string)" not in plan("n") and "array_position" in plan("s")
