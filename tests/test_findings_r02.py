"""What the second round's findings were about, on small tables."""

import re

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from superstep import measures, workloads
from superstep import surrounding  # noqa: F401
from superstep.matrix import dense as D
from superstep.plans import placement as P
from superstep.sources import tables as T

SF = "/root/testdata/sf0.001"


def check_sql(spark, name, folder=SF):
    con = duckdb.connect()
    for t in workloads._TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    for p in [] if folder == SF else folder.iterdir():
        con.execute(f"CREATE OR REPLACE VIEW {p.stem} AS SELECT * FROM '{p}/*.parquet'")
    want = con.execute(workloads.ORACLE_SQL[name])
    cols = [c[0] for c in want.description]
    got = workloads.QUERIES[name](spark, str(folder)).select(*cols).collect()
    assert got and sorted(map(repr, map(tuple, got))) == sorted(map(repr, want.fetchall()))


def test_salted_join_is_never_broadcast(spark):
    plan = measures.plan_report(workloads.QUERIES["o_join_salted"](spark, SF))
    assert plan["BroadcastExchange"] == 0 and plan["SortMergeJoin"] == 1


def test_lateral_takes_lines_of_any_order(spark, tmp_path):
    """Lines without an order row, orders that are there twice, lines without a key, and equal prices."""
    lines = spark.read.parquet(f"{SF}/lineitem.parquet").filter("l_orderkey < 50")
    odd = lines.filter("l_orderkey < 9").withColumn("l_orderkey", F.when(F.col("l_orderkey") > 4, F.col("l_orderkey") + 10**9)).withColumn("l_extendedprice", F.lit(5.0))
    lines.unionByName(odd).write.parquet(f"{tmp_path}/lineitem.parquet")
    orders = spark.read.parquet(f"{SF}/orders.parquet").filter("o_orderkey < 30")
    orders.unionByName(orders.filter("o_orderkey < 5")).write.parquet(f"{tmp_path}/orders.parquet")
    check_sql(spark, "o_lateral", tmp_path)


def test_generated_graphs_lie_on_customers(spark, tmp_path):
    """Keys that are missing take their edges with them."""
    spark.read.parquet(f"{SF}/customer.parquet").filter("c_custkey not in (7, 30, 90)").write.parquet(f"{tmp_path}/customer.parquet")
    check_sql(spark, "o_graphgen")
    check_sql(spark, "o_graphgen", tmp_path)


def test_small_product_reads_parts(spark, tmp_path):
    spark.read.parquet(f"{SF}/part.parquet").filter("p_partkey % 3 > 0").write.parquet(f"{tmp_path}/part.parquet")
    check_sql(spark, "w_m05_sample10")
    check_sql(spark, "w_m05_sample10", tmp_path)


@pytest.mark.parametrize("rows_a_batch", ["3", "10000"])
def test_blocks_are_made_many_at_once(spark, rows_a_batch):
    """No group of its own for each block; entries of a block that come in several batches, twice in a cell, and blocks cut off at the ends."""
    rng = np.random.default_rng(5)
    i, j = rng.integers(0, 23, 300), rng.integers(0, 17, 300)
    m = np.zeros((23, 17))
    np.add.at(m, (i, j), 1.0)
    a = spark.createDataFrame([(int(x), int(y), 1.0) for x, y in zip(i, j, strict=True)], "i bigint, j bigint, v double")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", rows_a_batch)
    try:
        blocks = D.entries_to_blocks(a, 23, 17, 5)
        assert measures.plan_report(blocks)["InPandas"] == 0
        assert {(r.bi, r.bj): (r.nr, r.nc) for r in blocks.collect()}[4, 3] == (3, 2)
        assert np.array_equal(D.to_local(D.blocks_to_entries(blocks, 5), 23, 17), m)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


@pytest.mark.parametrize("sparse", [True, False])
def test_blocks_move_once_by_inner_index(spark, sparse):
    """No join pairs the blocks up: each is sent once, and pairs are made in the task."""
    rng = np.random.default_rng(6)
    x, y = rng.integers(-2, 3, (19, 90)).astype(float), rng.integers(-2, 3, (90, 13)).astype(float)
    df = lambda m: spark.createDataFrame([(int(i), int(j), float(m[i, j])) for i, j in zip(*np.nonzero(m), strict=True)], "i bigint, j bigint, v double")
    found = D.multiply_by_blocks(df(x), df(y), 4, sparse)
    plan = measures.plan_report(found)
    assert not any(n for k, n in plan.items() if k.endswith("Join"))
    assert np.array_equal(D.to_local(found, 19, 13), x @ y)


def test_similar_pairs_copy_rows_by_groups(spark, monkeypatch):
    """A row is copied once a group, not once a block of the other side, and every pair is found once."""
    rng = np.random.default_rng(7)
    x = rng.normal(size=(300, 8))
    rows = spark.createDataFrame([(7 * i, r.tolist()) for i, r in enumerate(x)], "i bigint, row array<double>")
    want = sorted((7 * i, 7 * j) for i, j in zip(*np.nonzero(np.triu(x @ x.T > 4, 1)), strict=True))
    for held in (100_000, 40):
        monkeypatch.setattr(D, "PAIR_ROWS", held)
        monkeypatch.setattr(D, "PAIR_CELLS", 500)
        found = D.similar_pairs(rows, 4.0)
        assert sorted((r.i, r.j) for r in found.collect()) == want
    assert "InPandas" not in workloads.QUERIES["o_knn_edges"](spark, SF)._jdf.queryExecution().executedPlan().toString()


def test_product_fold_keeps_the_product_once(spark, tmp_path, monkeypatch):
    """Only the batch is cut; the product goes to its version's files alone."""
    from superstep.streaming import events as E

    seen, was = [], E.cut
    monkeypatch.setattr(E, "cut", lambda df: (seen.append(df), was(df))[1])
    fold = E.product_fold(spark, f"{tmp_path}/kept")
    for k in range(2):
        fold.put(spark.createDataFrame([(0, k, 2.0), (1, k, 3.0)], "i bigint, j bigint, v double"), k)
    assert len(seen) == 2
    assert sorted((r.i, r.j, r.v) for r in fold.tables()[1].collect()) == [(0, 0, 8.0), (0, 1, 12.0), (1, 0, 12.0), (1, 1, 18.0)]


def reported(e, parts):
    """``P.reports``, strategy by strategy."""
    rows = []
    for n in parts:
        cut = P.assign_edge_cut(e, n).agg(F.avg(F.col("is_cut").cast("double"))).first()[0]
        rows += [(*P.report(e, n, how).first(), cut) for how in (*P.HASHED, "degree_hash")]
    return sorted(map(tuple, rows))


@pytest.mark.parametrize("hubs", [0, 40])
def test_placements_are_measured_without_moving_edges(spark, tmp_path, monkeypatch, hubs):
    """Documents that are there twice, without an id, a text or a word; tokens of any degree; graphs whose vertices are at both ends."""
    docs = spark.read.parquet(f"{SF}/documents.parquet").filter("doc_id < 30").select("doc_id", F.substring("text", 1, 400).alias("text"))
    assert measures.plan_report(T.doc_words(spark, SF))["Exchange hashpartitioning"] == 0
    odd = spark.createDataFrame([(3, "a b  b\tc"), (3, None), (None, "a x x"), (None, "y"), (40, None), (41, " \n")], "doc_id bigint, text string")
    docs.unionByName(odd).write.parquet(f"{tmp_path}/documents.parquet")
    monkeypatch.setattr(P, "HUBS", hubs)
    sized = T.word_edges(T.doc_words(spark, str(tmp_path)))
    assert sorted(map(str, sized.select("src", "dst").collect())) == sorted(map(str, T.doc_token(spark, str(tmp_path)).collect()))
    mixed = spark.range(400).select((F.col("id") % 20).alias("src"), (F.col("id") * 7 % 31).alias("dst")).distinct()
    for e in (sized, mixed, mixed.limit(0)) if hubs else (sized,):
        assert sorted(map(tuple, P.reports(e, (16, 64)).collect())) == reported(e.select("src", "dst"), (16, 64))
    with pytest.raises(ValueError):
        P.reports(mixed, (12, 64))


@pytest.mark.parametrize("held", [None, 40])
def test_sparse_blocks_move_as_their_cells(spark, monkeypatch, held):
    """No dense block of either side moves and no sum is made by groups; entries of one cell, empty inner blocks, odd ends, and tasks that send sums before they are done."""
    if held:
        monkeypatch.setattr(D, "HELD_CELLS", held)
        monkeypatch.setattr(D, "SENT_CELLS", held)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7" if held else "10000")
    try:
        rng = np.random.default_rng(8)
        df = lambda i, j: spark.createDataFrame([(int(x), int(y), float(x % 3 - y % 4)) for x, y in zip(i, j, strict=True)], "i bigint, j bigint, v double")
        local = lambda e, shape: D.to_local(e, *shape)
        a, b = df(rng.integers(0, 23, 250), rng.choice([3, 4, 5, 17, 39, 40], 250)), df(rng.choice([3, 5, 6, 17, 40, 44], 150), rng.integers(0, 14, 150))
        want = local(a, (23, 45)) @ local(b, (45, 14))
        for inner in (None, 45):
            found = D.multiply_sparse_blocks(a, b, 4, inner)
            plan = found._jdf.queryExecution().executedPlan().toString()
            assert "InPandas" not in plan and "ObjectHashAggregate" not in plan and len(re.findall(r"\bExchange ", plan)) == 2
            rows = found.collect()
            assert len({(r.i, r.j) for r in rows}) == len(rows) == np.count_nonzero(want)
            assert all(want[r.i, r.j] == r.v for r in rows)
        assert D.multiply_sparse_blocks(a.limit(0), b, 4).collect() == D.multiply_sparse_blocks(a, b.limit(0), 4).collect() == []
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
