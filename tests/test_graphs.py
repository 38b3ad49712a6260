import os

import pytest
from pyspark.sql import functions as F

from superstep import baselines, measures
from superstep.operators import graph as G
from superstep.operators import supersteps as S
from superstep.operators.contract import star_components
from superstep.plans import placement as P
from superstep.streaming.events import merge_components


@pytest.fixture(scope="module")
def h(spark):
    v = spark.createDataFrame([(1, 30), (2, 25), (3, 40), (4, 61), (5, 7)], "id bigint, age int")
    return G.PropertyGraph(v, spark.createDataFrame([(1, 2), (1, 3), (2, 3), (3, 1), (4, 3)], "src bigint, dst bigint"))


def pairs(df, *cols):
    return {tuple(r[c] for c in cols)[0]: r[cols[1]] for r in df.collect()}


@pytest.mark.parametrize("rounds, ranks", [(1, {1: 1.0, 2: 0.575, 3: 2.275, 4: 0.15, 5: 0.15}), (2, {1: 2.08375, 2: 0.575, 3: 1.19125, 4: 0.15, 5: 0.15})])
@pytest.mark.parametrize("mode", ["full", "delta"])
def test_rank_by_hand(h, rounds, ranks, mode):
    assert pairs(S.page_rank(h, fixed_iter=rounds, mode=mode).state, "id", "rank") == pytest.approx(ranks)


def test_rank_settles(h):
    run = S.page_rank(h, tol=1e-8)
    assert pairs(run.state, "id", "rank") == pytest.approx({1: 1.490107, 2: 0.783296, 3: 1.576597, 4: 0.15, 5: 0.15}, abs=1e-5)
    left = [r["residual"] for r in run.rounds]
    assert all(b <= 0.86 * a + 1e-9 for a, b in zip(left[2:], left[3:], strict=False))


@pytest.mark.parametrize("kw", [{}, {"method": "spread"}, {"method": "spread", "send": "all"}, {"method": "spread", "combine": "grouped_list"}, {"method": "spread", "salt": 3}])
def test_components(h, kw):
    assert pairs(S.connected_components(h, **kw).state, "id", "component") == {1: 4, 2: 4, 3: 4, 4: 4, 5: 5}


def test_overwrite_never_settles(spark):
    g = G.PropertyGraph.from_edges(spark.createDataFrame([(1, 2)], "src bigint, dst bigint"))
    assert S.connected_components(g, mode="overwrite", max_iter=6).rounds[-1]["active"] == 2


def test_strong_components_and_ancestors(h):
    assert pairs(S.strongly_connected_components(h), "id", "component") == {1: 3, 2: 3, 3: 3, 4: 4, 5: 5}
    assert pairs(S.max_ancestor(h).state, "id", "label") == {1: 4, 2: 4, 3: 4, 4: 4, 5: 5}


def test_deep_graphs_settle(spark, monkeypatch):
    """Long paths: nothing stops before it is settled. The contracted components and trimming take a path of 300, and of 24, without a named number of rounds."""

    def kept(df):  # rounds without files: the number of rounds is what is tested
        return spark.createDataFrame(df.toArrow()) if df.columns else df

    n = 300
    up = G.PropertyGraph.from_edges(spark.range(n).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")).coalesce(1))
    assert pairs(S.connected_components(up).state, "id", "component") == {k: n for k in range(n + 1)}
    down = G.PropertyGraph.from_edges(spark.range(24).select((F.col("id") + 1).alias("src"), F.col("id").alias("dst")).coalesce(1))
    assert pairs(S.strongly_connected_components(down), "id", "component") == {k: k for k in range(25)}
    monkeypatch.setattr(S, "cut", kept)
    monkeypatch.setattr(S, "forget", lambda df: None)
    n = 210 if os.environ.get("SUPERSTEP_DEEP") else 40  # the longer path takes minutes
    up = G.PropertyGraph.from_edges(spark.range(n).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")).coalesce(1))
    run = S.hop_distance(up, [0])
    assert pairs(run.state, "id", "hops") == {k: k for k in range(n + 1)} and run.settled


def test_named_rounds_say_whether_settled(spark):
    g = G.PropertyGraph.from_edges(spark.range(8).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")))
    short, whole = S.connected_components(g, method="spread", max_iter=3), S.connected_components(g, method="spread")
    assert not short.settled and short.rounds[-1]["active"] > 0 and whole.settled and {r.component for r in whole.state.collect()} == {8}
    assert S.page_rank(g, fixed_iter=0).rounds == [] and pairs(S.page_rank(g, fixed_iter=0).state, "id", "rank") == {k: 1.0 for k in range(9)}
    for norm in ("l2", "linf"):
        assert S.page_rank(g, tol=0.5, norm=norm).settled


def test_chain_of_classes(spark):
    """Cycles of two in a row, ids falling along it."""
    e = [(20 - 2 * k, 19 - 2 * k) for k in range(5)] + [(19 - 2 * k, 20 - 2 * k) for k in range(5)] + [(19 - 2 * k, 18 - 2 * k) for k in range(4)]
    got = pairs(S.strongly_connected_components(G.PropertyGraph.from_edges(spark.createDataFrame(e, "src bigint, dst bigint"))), "id", "component")
    assert got == {v: 20 - 2 * k for k in range(5) for v in (20 - 2 * k, 19 - 2 * k)}


def test_a_round_has_one_exchange_and_leaves_no_files(spark, monkeypatch):
    seen, was = [], S.cut
    monkeypatch.setattr(S, "cut", lambda df: (seen.append(df), was(df))[1])
    monkeypatch.setattr(S, "parts_for", lambda spark, rows: 3)  # one partition would need no exchange
    spark.conf.set("spark.sql.adaptive.enabled", "true")
    g = G.PropertyGraph.from_edges(spark.range(40).select(F.col("id").alias("src"), (F.col("id") * 7 % 41).alias("dst")))
    folder = spark.sparkContext._jsc.sc().getCheckpointDir()
    files = lambda: sum(len(f) > 0 for _, _, f in os.walk(folder.get().removeprefix("file:"))) if folder.isDefined() else 0
    before = files()
    run = S.connected_components(g, method="spread")
    assert measures.plan_report(seen[-1])["Exchange hashpartitioning"] == 1
    assert spark.conf.get("spark.sql.adaptive.enabled") == "true" and files() <= before + 1  # the last state
    assert measures.messages(run)[0] == 2 * g.edges.filter("src <> dst").count() + g.edges.filter("src = dst").count()


def test_hub_is_shared_out(spark):
    """One vertex with all edges: with a salt several tasks work on its edges, and the result is the same."""
    hub = G.PropertyGraph.from_edges(spark.range(1, 3000).select(F.lit(0).cast("bigint").alias("src"), F.col("id").alias("dst")))
    assert {r.component for r in S.connected_components(hub, method="spread", salt=4).state.collect()} == {2999}
    assert measures.vertex_rows_shipped(hub, 16) <= 3000 + 16


def test_overwrite_needs_a_length(h):
    with pytest.raises(ValueError):
        S.connected_components(h, mode="overwrite")


def test_long_path_takes_few_rounds_contracted(spark):
    e = spark.range(200).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    assert {r["component"] for r in star_components(e).collect()} == {0}
    assert [n for _, n in baselines.spread_vs_contract(spark, [4, 8])] == [5, 9]


def test_components_edge_cases(spark):
    none = spark.createDataFrame([], "src bigint, dst bigint")
    assert star_components(none).collect() == []
    odd = spark.createDataFrame([("b", "a"), ("a", "b"), ("c", "c"), (None, "z")], "src string, dst string")
    assert pairs(star_components(odd), "id", "component") == {"a": "a", "b": "a"}


def test_oldest_follower(h):
    assert pairs(G.oldest_follower(h), "id", "oldest_age") == {1: 40, 2: 30, 3: 61}
    assert pairs(G.oldest_follower(h, with_who=True), "id", "follower") == {1: 3, 2: 1, 3: 4}
    assert pairs(G.oldest_follower(h, include_missing=True), "id", "oldest_age") == {1: 40, 2: 30, 3: 61, 4: None, 5: None}


def test_triangles_masks_degrees(spark, h):
    assert pairs(S.triangle_count(h), "id", "triangles") == {1: 1, 2: 1, 3: 1, 4: 0, 5: 0}
    keep = spark.createDataFrame([(1,), (3,), (4,)], "id bigint")
    assert {(r.src, r.dst) for r in h.mask_vertices(keep=keep).edges.collect()} == {(1, 3), (3, 1), (4, 3)}
    assert h.mask(h).edges.count() == 5
    assert {r.id: (r.in_deg, r.out_deg) for r in h.degrees().collect()} == {1: (1, 2), 2: (1, 1), 3: (3, 1), 4: (0, 1), 5: (0, 0)}


def test_triplet_strategies_agree_and_edges_stay(spark, h):
    g = G.PropertyGraph(h.vertices.filter("id <> 2"), h.edges)
    rows = [sorted((r.edge.src, r.edge.dst, r.src and r.src.age, r.dst and r.dst.age) for r in G.triplets(g, how).collect()) for how in ("broadcast", "two_join", "routed", "or_join")]
    key = [sorted(map(str, r)) for r in rows]
    assert key[0] == key[1] == key[2] == key[3] and len(rows[0]) == 5


def test_one_end_is_enough(h):
    one = G.aggregate_messages(h, F.max, to_dst=F.col("src.age"), needs="src")
    assert sum(v for k, v in measures.plan_report(one).items() if k.endswith("Join")) == 1


def test_vertex_cut(spark):
    e = spark.range(400).select((F.col("id") % 20).alias("src"), (F.col("id") * 7 % 31).alias("dst")).distinct()
    for how in ("source_1d", "target_1d", "pair_hash", "canonical_pair", "grid_2d", "degree_hash"):
        placed = P.assign(e, 16, how)
        assert placed.count() == e.count() and placed.filter("pid < 0 OR pid >= 16").count() == 0
    most = P.routing(P.assign(e, 16, "grid_2d")).groupBy("id").count().agg(F.max("count")).first()[0]
    assert most <= 7


def test_incremental_components(spark):
    a = merge_components(None, spark.createDataFrame([(5, 6), (8, 9)], "src bigint, dst bigint"))
    b = merge_components(a, spark.createDataFrame([(6, 8), (1, 2)], "src bigint, dst bigint"))
    assert pairs(b, "id", "component") == {1: 1, 2: 1, 5: 5, 6: 5, 8: 5, 9: 5}


def test_baselines_agree(h):
    assert pairs(baselines.file_per_round(h), "id", "component") == {1: 4, 2: 4, 3: 4, 4: 4, 5: 5}
    assert measures.same_partition(S.connected_components(h).state, S.connected_components(h, pick="min").state)
