import math
import os

import duckdb
import pytest

import __spark_entry__ as entry

DATA = "/root/testdata/sf0.001"
NAMES = [n for n in ("q01_tensor_build", "q07_fold", "q19_mttkrp_reuse_m2", "q29_grams_hadamard", "q31_update_tensor_factor", "q33_update_matrix_factor", "q35_objective", "q52_gradient_frames", "q80_join_asof", "q107_dense_index", "q160_stream_tumbling", "q163_stream_dedup")]


def norm(v):
    return None if v is None or isinstance(v, float) and math.isnan(v) else round(v, 6) if isinstance(v, float) else str(v)


@pytest.mark.skipif(not os.path.isdir(DATA), reason="test tables are not here")
@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, name):
    con = duckdb.connect()
    for t in os.listdir(DATA):
        con.sql(f"CREATE VIEW {t.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{DATA}/{t}')")
    got = entry.queries()[name](spark, DATA)
    cols = sorted(got.columns)
    want = con.sql(entry.oracle_sql()[name])
    at = [want.columns.index(c) for c in cols]
    key = lambda r: tuple(map(str, r))
    assert sorted((tuple(norm(r[c]) for c in cols) for r in got.collect()), key=key) == sorted((tuple(norm(r[i]) for i in at) for r in want.fetchall()), key=key)


@pytest.mark.skipif(not os.path.isdir(DATA), reason="test tables are not here")
def test_entry(spark):
    assert entry.entry(spark).count() == 150


def test_oracles_name_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries())
