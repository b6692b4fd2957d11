"""Queries that made their data up read a given table now, in all its rows."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "conversations"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def same(spark, duck, name):
    got = entry.queries()[name](spark, SF)
    want = duck.sql(entry.oracle_sql()[name])
    assert got.inputFiles() or name == "set_union_levels"
    assert sorted(map(tuple, got.select(*want.columns).collect()), key=repr) == sorted(want.fetchall(), key=repr)


def test_tree_json(spark, duck):
    import json

    got = json.dumps([r.asDict(True) for r in entry.queries()["tree_json"](spark, SF).collect()], default=str)
    assert all(r[0] in got for r in duck.sql("SELECT DISTINCT role FROM conversations").fetchall())


def test_w8_running_example(spark, duck):
    same(spark, duck, "w8_running_example")


def test_table2_cells(spark, duck):
    same(spark, duck, "table2_cells")


def test_table3_tokens(spark, duck):
    same(spark, duck, "table3_tokens")


def test_item_lattice(spark, duck):
    same(spark, duck, "item_lattice")


def test_set_union_levels(spark, duck):
    same(spark, duck, "set_union_levels")


def test_join_cross_levels(spark, duck):
    same(spark, duck, "join_cross_levels")


def test_synth_paths(spark, duck):
    same(spark, duck, "synth_paths")


def test_synth_source(spark, duck):
    same(spark, duck, "synth_source")


def test_bruteforce_demo(spark, duck):
    got = {r.pattern: r.support for r in entry.queries()["bruteforce_demo"](spark, SF).collect()}
    want = duck.sql("""SELECT 'segment=' || c_mktsegment || ' & region:' || r_name || ':*', count(*) FROM customer JOIN nation ON c_nationkey = n_nationkey
        JOIN region ON n_regionkey = r_regionkey GROUP BY ALL HAVING count(*) >= (SELECT ceil(count(*) * 0.01) FROM customer)""").fetchall()
    found = {" & ".join(sorted(k.split(" & "))): v for k, v in got.items()}
    assert want and all(found[" & ".join(sorted(k.split(" & ")))] == n for k, n in want)
