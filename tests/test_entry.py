import importlib

import duckdb
import pytest

from superstep import surrounding, workloads  # noqa: F401

SF = "/root/testdata/sf0.001"


def test_names():
    entry = importlib.import_module("__spark_entry__")
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["w_g05_rank_weighted", "w_g12_cc_contract", "w_g20_triangles", "w_g24_oldest_all", "w_m05_sample10", "o_join_asof", "o_join_interval", "st_tumbling", "st_sliding", "st_session", "st_late", "st_dedup", "st_interval_join", "st_succession", "st_product", "w_s10_refresh", "w_m02_row_centroid", "w_m09_block_supply_sparse", "o_join_or", "o_join_salted", "o_win_range", "o_udf_udtf", "o_udf_udaf", "o_roundtrip_bucketed", "o_lateral", "o_knn_edges"])
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in workloads._TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = con.execute(workloads.ORACLE_SQL[name])
    cols = [c[0] for c in want.description]
    got = workloads.QUERIES[name](spark, SF).select(*cols).collect()
    assert sorted(map(repr, map(tuple, got))) == sorted(map(repr, want.fetchall()))
