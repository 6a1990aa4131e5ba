import os
import re

import duckdb
import pytest

import __spark_entry__ as entry

DATA = "/root/testdata/sf0.01"
pytestmark = pytest.mark.skipif(not os.path.isdir(DATA), reason="test tables are not here")


def both(spark, name):
    """The rows of a query and of its SQL, columns by name."""
    con = duckdb.connect()
    for t in os.listdir(DATA):
        con.sql(f"CREATE VIEW {t.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{DATA}/{t}')")
    got, want = entry.queries()[name](spark, DATA), con.sql(entry.oracle_sql()[name])
    cols = sorted(got.columns)
    at = [want.columns.index(c) for c in cols]
    return sorted((tuple(r[c] for c in cols) for r in got.collect()), key=str), sorted((tuple(r[i] for i in at) for r in want.fetchall()), key=str)


def size(table):
    return duckdb.sql(f"SELECT count(*) FROM read_parquet('{DATA}/{table}.parquet')").fetchall()[0][0]


@pytest.mark.parametrize("op", ["q112_union_all", "q113_union_distinct", "q114_intersect", "q114b_intersect_all", "q115_except", "q116_except_all"])
def test_set_operations_take_every_customer(spark, op):
    got, want = both(spark, op)
    assert got and got == want
    if op == "q112_union_all":
        assert len(got) == size("customer") + size("supplier")
    if op == "q116_except_all":
        assert len(got) >= size("customer") - size("supplier")


@pytest.mark.parametrize("join", ["q73_join_left", "q74_join_full", "q74b_join_right"])
def test_outer_joins_keep_every_row(spark, join):
    got, want = both(spark, join)
    assert got == want
    customers, orders = {c for c, _ in got if c is not None}, [o for _, o in got if o is not None]
    if join != "q74b_join_right":
        assert len(customers) == size("customer") and any(o is None for _, o in got)
    if join != "q73_join_left":
        assert len(orders) == len(set(orders)) == size("orders") and any(c is None for c, _ in got)


def test_null_placement_shows_the_nulls(spark):
    got, want = both(spark, "q108_sort_nulls")
    assert got == want and len(got) == size("customer")
    by_place = [n for _, n, _ in sorted(got, key=lambda r: r[2])]
    nulls = by_place.count(None)
    assert 0 < nulls < len(got) and by_place[-nulls:] == [None] * nulls


@pytest.mark.parametrize("name", ["q91_pivot", "q91b_unpivot"])
def test_pivot_names_every_nation(spark, name):
    got, want = both(spark, name)
    assert got == want
    cells = sum(v is not None for r in got for v in r[:-1]) if name == "q91_pivot" else len(got)
    assert cells == 6 * 25


def test_self_join_meets_only_keys_that_are_near(spark, tmp_path):
    """Keys of one nation and segment, negative, repeated and far ones among them: only neighbouring stretches meet."""
    keys = [*range(-150, 4000, 3), 99, 100, 199, 200, 200, 10**15, 10**15 + 100, 10**15 + 101, None]
    rows = [(k, None if k == 6 else 1, "A") for k in keys]
    spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_mktsegment string").write.parquet(f"{tmp_path}/customer.parquet")
    got = entry.queries()["q81_join_self"](spark, str(tmp_path))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW customer AS SELECT * FROM read_parquet('{tmp_path}/customer.parquet/*.parquet')")
    assert sorted(map(tuple, got.collect())) == sorted(con.sql(entry.oracle_sql()["q81_join_self"]).fetchall())
    joins = re.findall(r"Join \[([^]]*)\]", got._jdf.queryExecution().executedPlan().toString())
    assert any("stretch" in j for j in joins)
