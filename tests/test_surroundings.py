import numpy as np
import pytest
from pyspark.sql import functions as F

from superstep import workloads
from superstep.matrix import coordinate as C
from superstep.matrix import dense as D
from superstep.operators import graph as G
from superstep.plans import placement, storage
from superstep.streaming import events as E

SF = "/root/testdata/sf0.001"


def test_sketches_stay_within_their_error(spark):
    got = {r.event_type: r for r in workloads.QUERIES["o_agg_approx"](spark, SF).collect()}
    for kind, part in spark.read.parquet(f"{SF}/events.parquet").toPandas().groupby("event_type"):
        assert got[kind].users == pytest.approx(part.user_id.nunique(), rel=0.15)
        assert abs((part.value <= got[kind]["median"]).mean() - 0.5) < 0.02


def test_greedy_placement_is_even_and_cuts_less(spark):
    e = spark.range(3000).select((F.col("id") % 60).alias("src"), (F.col("id") * F.col("id") % 311 + 100).alias("dst")).distinct()
    r = {how: placement.report(e, 8, how).first() for how in ("greedy_local", "pair_hash")}
    assert placement.assign(e, 8, "greedy_local").select("src", "dst").exceptAll(e).count() == 0
    assert r["greedy_local"].replicas < r["pair_hash"].replicas
    assert r["greedy_local"].max_edges < 2 * e.count() / 8


def test_refresh_moves_changed_rows_only(spark):
    v = spark.createDataFrame([(1, "a"), (2, "b")], "id bigint, name string")
    view = storage.ReplicatedView.build(G.PropertyGraph(v, spark.createDataFrame([(1, 2), (2, 3)], "src bigint, dst bigint")), 4)
    after = view.refresh(spark.createDataFrame([(2, "B"), (9, "z")], "id bigint, name string")).triplets()
    assert sorted((r.edge.src, r.src.name, r.dst and r.dst.name) for r in after.collect()) == [(1, "a", "B"), (2, "B", None)]


def test_stored_graph_needs_no_exchange_by_its_key(spark):
    g = storage.read_graph(spark, storage.write_graph(G.PropertyGraph.from_edges(spark.createDataFrame([(1, 2), (2, 3)], "src bigint, dst bigint")), 4))
    plan = g.edges.groupBy("pid").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    assert {(r.src, r.dst) for r in g.edges.collect()} == {(1, 2), (2, 3)}


@pytest.mark.parametrize("size", [1, 2, 3, 7])
def test_products_by_blocks(spark, size):
    a = spark.createDataFrame([(0, 0, 1.0), (0, 2, 2.0), (1, 1, 3.0), (2, 0, -1.0)], "i bigint, j bigint, v double")
    b = spark.createDataFrame([(0, 1, 4.0), (2, 1, -2.0), (1, 0, 5.0), (2, 2, 6.0)], "i bigint, j bigint, v double")
    want = {(0, 2): 12.0, (1, 0): 15.0, (2, 1): -4.0}
    for f in (D.multiply_by_blocks, D.multiply_sparse_blocks):
        assert {(r.i, r.j): r.v for r in f(a, b, size).collect()} == want
        assert f(a.limit(0), b, size).collect() == []


def test_product_grows_by_increments(spark):
    rng = np.random.default_rng(3)
    m, state = np.zeros((4, 6)), None
    for _ in range(3):
        d = rng.integers(-2, 3, (4, 6)).astype(float)
        m += d
        cells = [(int(i), int(j), float(d[i, j])) for i, j in zip(*np.nonzero(d), strict=True)]
        state = E.merge_product(state, spark.createDataFrame(cells, "i bigint, j bigint, v double"))
    got = np.zeros((4, 4))
    for r in C.entries(state[1]).collect():
        got[r.i, r.j] = r.v
    assert (got == m @ m.T).all()


def test_streams_of_nothing(spark, tmp_path):
    for name in ("events", "customer"):
        spark.read.parquet(f"{SF}/{name}.parquet").limit(0).write.parquet(f"{tmp_path}/{name}.parquet")
    for f in (E.tumbling, E.sliding, E.sessions, E.late, E.deduplicated, E.with_customers, E.views_to_purchases, E.successions):
        assert f(spark, str(tmp_path)).collect() == []
