"""Queries that once made up their rows: small tables with gaps, repeats and nulls tell whether these are read."""

import datetime as dt

import duckdb
import pytest

import __spark_entry__ as entry


def write(spark, at, more=0):
    """The tables under ``at``; with ``more`` as many rows, but other keys and values, and a customer less."""
    day = lambda k: dt.datetime(1995 + k % 7, 1 + k % 12, 3)
    rows = {
        "customer": ([(k, k % 25, float(k % 3 - 1)) for k in (5 + more, 7, 7, 2000 if not more else 7, 10**12 + more)] + [(None, 3, 1.0)], "c_custkey long, c_nationkey int, c_acctbal double"),
        "part": ([(10 * k + 3, f"type {k % 3}", f"brand {k % 4}") for k in range(9)] + [(900, None, "brand 1")], "p_partkey long, p_type string, p_brand string"),
        "supplier": ([(k * k + 1,) for k in range(4)], "s_suppkey long"),
        "lineitem": ([(1 + k % 4, day(k), float(1 + more + k % 50)) for k in range(40)], "l_linenumber int, l_shipdate timestamp, l_quantity double"),
    }
    for name, (data, schema) in rows.items():
        spark.createDataFrame(data, schema).coalesce(2).write.parquet(f"{at}/{name}.parquet")
    return str(at)


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    return write(spark, tmp_path_factory.mktemp("given"))


@pytest.fixture(scope="module")
def others(spark, tmp_path_factory):
    return write(spark, tmp_path_factory.mktemp("others"), 1)


NAMES = ("q08_kron", "q09_khatri_rao", "q140_udf_scalar", "q141_pandas_udf", "q142_udaf_vecsum", "q143_udtf_rank_rows", "q144_map_in_arrow", "q170_random_source", "q26_gram_partition", "q27_gram_per_row", "q28_gram_self_join", "q28b_gram_native")


@pytest.mark.parametrize("name", NAMES)
def test_rows_come_from_the_table(spark, tables, name):
    con = duckdb.connect()
    for t in ("customer", "part", "supplier", "lineitem"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{tables}/{t}.parquet/*.parquet')")
    got, want = entry.queries()[name](spark, tables), con.sql(entry.oracle_sql()[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    at = [want.columns.index(c) for c in cols]
    if name == "q142_udaf_vecsum":  # a nation whose customers have no keys has no vector to sum
        want = want.filter("v0 IS NOT NULL")
    mine = sorted((tuple(r[c] for c in cols) for r in got.collect()), key=str)
    assert mine and mine == sorted((tuple(r[i] for i in at) for r in want.fetchall()), key=str)


@pytest.mark.parametrize("name", NAMES)
def test_other_keys_and_values_give_other_rows(spark, tables, others, name):
    one, two = (sorted(map(str, entry.queries()[name](spark, d).collect())) for d in (tables, others))
    assert one != two
