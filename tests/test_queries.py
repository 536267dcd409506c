"""Every query with a SQL twin on the smallest tables, and all others for rows and columns."""

import pytest
from compare import TABLES, connect, same

import __spark_entry__ as entry
from lingsum.queries.registry import QUERIES, SQL

SLOW = {"agg_signatures"}


@pytest.fixture(scope="module")
def connection(sf):
    return connect(sf)


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_sql(name, spark, sf, connection):
    same(entry.queries()[name](spark, sf), SQL[name], connection)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_runs(name, spark, sf):
    df = entry.queries()[name](spark, sf)
    assert df.columns and df.limit(5).collect() is not None


def test_measures_over_all_customers(spark, sf):
    from lingsum.queries.translation import banded

    customers = spark.read.parquet(f"{sf}/customer.parquet").count()
    assert banded(spark, sf).groupBy().sum("weight").first()[0] == pytest.approx(customers)
    assert entry.queries()["m_sigma"](spark, sf).select("sigma").distinct().count() > 1


def test_no_peer_with_answers_is_skipped(spark, sf, connection):
    rows = entry.queries()["m_peers"](spark, sf).collect()
    assert any(not r.may_answer for r in rows) and all(r.may_answer or not r.hits for r in rows)
    held = connection.sql("SELECT count(*) AS n FROM customer WHERE c_mktsegment = 'FURNITURE' AND c_acctbal > 7500").df()["n"][0]
    assert held and sum(r.hits for r in rows) == held


def test_halves_hold_every_customer(spark, sf):
    from lingsum.queries.relational import halves

    known, new, every = halves(spark, sf)
    assert every.count() == spark.read.parquet(f"{sf}/customer.parquet").count()
    assert new.join(known, ["nation", "segment"], "left_anti").count() and entry.queries()["set_union_cells"](spark, sf).count() == every.select("nation", "segment").distinct().count()


def test_no_registered_query_thins_its_tables():
    for name, sql in SQL.items():
        if not name.startswith(("m_insert", "m_update", "m_delete", "m_bank", "st_delete", "win_leaf_curve_shuffled", "filter_null", "filter_inc", "join_null_safe")):
            assert "custkey % " not in sql.replace("c_custkey % 2 AS half", ""), name


def test_star_experiments_hold_every_cell(spark, sf):
    cells = entry.queries()["agg_distinct_cells"](spark, sf).first().cells
    assert cells > 150 and entry.queries()["m_depth_curve"](spark, sf).groupBy().max("leaves").first()[0] == cells


def test_records_after_a_long_header(spark, tmp_path):
    from lingsum.sources.records import read_xml_records

    head = "".join(f'<note id="{i}"><x>text</x></note>\n' for i in range(3000))
    (tmp_path / "a.xml").write_text(f"<all>\n{head}" + "".join(f'<client id="{i}"><x>1</x></client>\n' for i in range(4000)) + "</all>")
    assert read_xml_records(spark, str(tmp_path)).count() == 4000


def test_flagship(spark):
    rows = entry.entry(spark).collect()
    assert rows and all("rows:" in r["statement"] or "of the rows" in r["statement"] for r in rows)


def tables(sf, folder, **new):
    """A folder of the tables in which the named ones are made by SQL over the given ones."""
    connection = connect(sf)
    for name, sql in new.items():
        connection.sql(f"COPY ({sql}) TO '{folder}/{name}.parquet' (FORMAT parquet)")
    for name in set(TABLES) - set(new):
        (folder / f"{name}.parquet").symlink_to(f"{sf}/{name}.parquet")
    return str(folder)


def test_star_curve_without_new_cells_in_between(spark, sf, tmp_path):
    line = "SELECT * REPLACE (i AS l_orderkey, CASE WHEN i < 34999 THEN 0.02 ELSE 0.05 END AS l_discount) FROM (SELECT * FROM lineitem ORDER BY ALL LIMIT 1), range(35000) r(i)"
    order = "SELECT * REPLACE (i AS o_orderkey) FROM (SELECT * FROM orders ORDER BY ALL LIMIT 1), range(35000) r(i)"
    folder = tables(sf, tmp_path, lineitem=line, orders=order)
    curve = entry.queries()["m_depth_curve_leaves"](spark, folder)
    assert [r.seen for r in curve.orderBy("seen").collect()] == [10_000, 40_000]
    same(curve, SQL["m_depth_curve_leaves"], connect(folder))


def test_bank_curve_without_new_cells_in_between(spark, sf, tmp_path):
    customer = "SELECT * REPLACE (i AS c_custkey, CASE WHEN i < 1599 THEN 0.0 ELSE 9000.0 END AS c_acctbal) FROM (SELECT * FROM customer ORDER BY ALL LIMIT 1), range(1600) r(i)"
    order = "SELECT * REPLACE (i AS o_custkey) FROM (SELECT * FROM orders ORDER BY ALL LIMIT 1), range(1600) r(i)"
    folder = tables(sf, tmp_path, customer=customer, orders=order)
    curve = entry.queries()["m_bank_curve"](spark, folder)
    assert [r.seen for r in curve.orderBy("seen").collect()] == [500, 2_000]
    same(curve, SQL["m_bank_curve"], connect(folder))


def test_sessions_reach_no_driver_and_need_no_order_of_ids(spark, sf, tmp_path):
    from pyspark.sql import functions as F

    # ids against time, so that files by id would come late
    folder = tables(sf, tmp_path, events="SELECT * REPLACE (999 - event_id AS event_id) FROM events UNION ALL SELECT * REPLACE (event_id + 1000 AS event_id, user_id + 100 AS user_id) FROM events")
    found = entry.queries()["st_session"](spark, folder)
    assert found.agg(F.sum("n")).first()[0] == 2000
    same(found, SQL["st_session"], connect(folder))
    assert not any(x.name.startswith("out_") for x in spark.catalog.listTables() if x.isTemporary and spark.table(x.name).columns == ["w", "user_id", "n", "first"])
    assert all("parquet" in x for x in found.inputFiles()) and found.inputFiles()


@pytest.mark.parametrize("name", ["fn_cost_model", "fn_space_model", "m_cost_model", "m_message_size"])
def test_models_read_a_given_table(name, spark, sf):
    files = entry.queries()[name](spark, sf).inputFiles()
    assert any(x.endswith("lineitem.parquet") for x in files)
