"""Queries by name over the given tables, and DuckDB's SQL for the same rows."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from superstep.matrix import coordinate as C
from superstep.matrix import dense as D
from superstep.operators import graph as G
from superstep.operators import supersteps as S
from superstep.plans import placement as P
from superstep.plans.lineage import scratch
from superstep.sources import tables as T
from superstep.streaming import events as E

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return keep


def _graph(name: str) -> Callable[[SparkSession, str], G.PropertyGraph]:
    return lambda spark, d: G.PropertyGraph.from_edges(getattr(T, name)(spark, d))


def _with(edges: str, rest: str) -> str:
    return f"WITH RECURSIVE e AS ({T.SQL[edges]}), v AS (SELECT src AS id FROM e UNION SELECT dst FROM e), {rest}"


def _rank_sql(edges: str, rounds: int, digits: int, weight: str = "1", base: str = "1.0", extra: str = "0", id_name: str = "id") -> str:
    return _with(
        edges,
        f"""o AS (SELECT src, sum({weight})::DOUBLE AS n FROM e GROUP BY src), s AS (SELECT e.src, e.dst, {weight} / o.n AS share FROM e JOIN o USING (src)),
        b AS (SELECT id, ({base})::DOUBLE AS start, id NOT IN (SELECT src FROM e) AS lost FROM v),
        r AS (SELECT 0 AS k, id, start AS rank, start, lost FROM b UNION ALL
          SELECT x.k + 1, x.id, 0.15 * x.start + 0.85 * (coalesce(sum(y.rank * s.share), 0) + {extra}), x.start, x.lost
          FROM r x LEFT JOIN s ON s.dst = x.id LEFT JOIN r y ON y.id = s.src WHERE x.k < {rounds} GROUP BY x.k, x.id, x.start, x.lost, x.rank)
        SELECT id AS {id_name}, round(rank, {digits}) AS rank FROM r WHERE k = {rounds}""",
    )


def _ranked(run: S.Run, digits: int = 6) -> DataFrame:
    return run.state.select("id", F.round("rank", digits).alias("rank"))


_SPREAD = """u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e),
  r AS (SELECT 0 AS k, id, id AS label FROM v UNION ALL
    SELECT x.k + 1, x.id, greatest(x.label, max(y.label)) FROM r x LEFT JOIN u ON u.dst = x.id LEFT JOIN r y ON y.id = u.src WHERE x.k < {rounds} GROUP BY x.k, x.id, x.label)
  SELECT id, label AS component FROM r WHERE k = {rounds}"""
_REACH = "c AS (SELECT id AS a, id AS b FROM v UNION SELECT c.a, e.dst FROM c JOIN e ON e.src = c.b)"

# ranks ------------------------------------------------------------------------------------------------------------


@query("w_g01_rank_fixed10", _rank_sql("purchase_error", 10, 6))
def _(spark, d):
    return _ranked(S.page_rank(_graph("purchase_error")(spark, d), fixed_iter=10))


@query("w_g02_rank_tol", _rank_sql("purchase_error", 150, 3))
def _(spark, d):
    return _ranked(S.page_rank(_graph("purchase_error")(spark, d), tol=1e-6), 3)


@query("w_g03_rank_dense", _rank_sql("user_succession", 30, 6))
def _(spark, d):
    return _ranked(S.page_rank(_graph("user_succession")(spark, d), tol=1e-9))


@query("w_g04_rank_dangling", _rank_sql("page_links", 5, 6))
def _(spark, d):
    return _ranked(S.page_rank(_graph("page_links")(spark, d), fixed_iter=5))


@query("w_g04_rank_dangling_self", _rank_sql("page_links", 5, 6, extra="CASE WHEN x.lost THEN x.rank ELSE 0 END"))
def _(spark, d):
    return _ranked(S.page_rank(_graph("page_links")(spark, d), fixed_iter=5, dangling="self"))


@query("w_g04_rank_dangling_uniform", _rank_sql("page_links", 5, 6, extra="(SELECT sum(z.rank) FILTER (z.lost) / count(*) FROM r z)"))
def _(spark, d):
    return _ranked(S.page_rank(_graph("page_links")(spark, d), fixed_iter=5, dangling="uniform"))


@query("w_g05_rank_weighted", _rank_sql("trade", 10, 6, weight="w"))
def _(spark, d):
    return _ranked(S.page_rank(_graph("trade")(spark, d), fixed_iter=10, weight="w"))


@query("w_g06_rank_personal", _rank_sql("purchase_error", 10, 6, base="CASE WHEN id = (SELECT min(id) FROM v) THEN 1 ELSE 0 END"))
def _(spark, d):
    g = _graph("purchase_error")(spark, d)
    return _ranked(S.page_rank(g, fixed_iter=10, sources=[g.vertices.agg(F.min("id")).first()[0]]))


@query("w_g07_rank_delta", ORACLE_SQL["w_g01_rank_fixed10"])
def _(spark, d):
    return _ranked(S.page_rank(_graph("purchase_error")(spark, d), fixed_iter=10, mode="delta"))


@query("w_g08_rank_matrix", ORACLE_SQL["w_g01_rank_fixed10"])
def _(spark, d):
    g = _graph("purchase_error")(spark, d)
    return C.rank_by_matrix(g.edges, g.vertices, 10).select("id", F.round("rank", 6).alias("rank"))


# components -------------------------------------------------------------------------------------------------------


@query("w_g10_cc_max", _with("pair_basket", _SPREAD.format(rounds=40)))
def _(spark, d):
    return S.connected_components(_graph("pair_basket")(spark, d)).state.select("id", "component")


@query("w_g10_cc_spread", ORACLE_SQL["w_g10_cc_max"])
def _(spark, d):
    """Labels travel an edge a round."""
    return S.connected_components(_graph("pair_basket")(spark, d), method="spread").state.select("id", "component")


@query("w_g11_cc_min", _with("pair_basket", _SPREAD.format(rounds=40).replace("greatest", "least").replace("max(y", "min(y")))
def _(spark, d):
    return S.connected_components(_graph("pair_basket")(spark, d), pick="min", method="spread").state.select("id", "component")


@query("w_g12_cc_contract", ORACLE_SQL["w_g10_cc_max"])
def _(spark, d):
    return S.connected_components(_graph("pair_basket")(spark, d), method="contract").state


@query("w_g12_cc_grouped", ORACLE_SQL["w_g10_cc_max"])
def _(spark, d):
    return S.connected_components(_graph("pair_basket")(spark, d), method="spread", send="all", combine="grouped_list").state.select("id", "component")


@query(
    "w_g13_cc_geo",
    """WITH t AS (SELECT r_regionkey::BIGINT AS id, r_regionkey AS r FROM region UNION ALL SELECT n_nationkey + 1000000000000, n_regionkey FROM nation
  UNION ALL SELECT c_custkey + 2000000000000, n_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey UNION ALL SELECT s_suppkey + 3000000000000, n_regionkey FROM supplier JOIN nation ON s_nationkey = n_nationkey)
  SELECT id, max(id) OVER (PARTITION BY r) AS component FROM t""",
)
def _(spark, d):
    return S.connected_components(_graph("geo_tree")(spark, d)).state.select("id", "component")


@query("w_g14_cc_chain", "SELECT event_id AS id, max(event_id) OVER (PARTITION BY user_id) AS component FROM events")
def _(spark, d):
    ids = T.load(spark, d, "events").select(F.col("event_id").alias("id"))
    return S.connected_components(G.PropertyGraph(ids, T.event_chain(spark, d)), method="contract").state


@query("w_g17_max_ancestor", _with("purchase_error", _REACH + " SELECT b AS id, max(a) AS label FROM c GROUP BY b"))
def _(spark, d):
    return S.max_ancestor(_graph("purchase_error")(spark, d)).state.select("id", "label")


@query("w_g18_scc", _with("purchase_error", _REACH + " SELECT x.a AS id, max(x.b) AS component FROM c x JOIN c y ON x.a = y.b AND x.b = y.a GROUP BY x.a"))
def _(spark, d):
    return S.strongly_connected_components(_graph("purchase_error")(spark, d))


_TRI = "u AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM e WHERE src <> dst), t AS (SELECT x.a, x.b, y.b AS c FROM u x JOIN u y ON x.b = y.a JOIN u z ON z.a = x.a AND z.b = y.b)"


def _triangles(spark, d, oriented: bool) -> DataFrame:
    found = (S.triangle_count(_graph(name)(spark, d), per_vertex=False, oriented=oriented).select(F.lit(name).alias("graph"), "triangles") for name in ("user_succession", "pair_basket"))
    return reduce(DataFrame.unionByName, found)


@query("w_g20_triangles", " UNION ALL ".join(f"SELECT '{name}' AS graph, * FROM ({_with(name, _TRI + ' SELECT count(*) AS triangles FROM t')})" for name in ("user_succession", "pair_basket")))
def _(spark, d):
    return _triangles(spark, d, True)


@query("w_g20_triangles_unoriented", ORACLE_SQL["w_g20_triangles"])
def _(spark, d):
    return _triangles(spark, d, False)


@query("w_g21_triangles_vertex", _with("user_succession", _TRI + ", n AS (SELECT unnest([a, b, c]) AS id FROM t) SELECT v.id, count(n.id) AS triangles FROM v LEFT JOIN n USING (id) GROUP BY v.id"))
def _(spark, d):
    return S.triangle_count(_graph("user_succession")(spark, d))


# triplets, masks, structure -------------------------------------------------------------------------------------------


def _flow(spark, d) -> G.PropertyGraph:
    return G.PropertyGraph(T.load(spark, d, "part").select(F.col("p_partkey").alias("id"), F.col("p_size").alias("age")), T.basket_flow(spark, d))


_OLD = f"WITH e AS ({T.SQL['basket_flow']})"


@query("w_g22_oldest_follower", _OLD + " SELECT dst AS id, max(p_size) AS oldest_age FROM e JOIN part ON p_partkey = src GROUP BY dst")
def _(spark, d):
    return G.oldest_follower(_flow(spark, d))


@query("w_g23_oldest_follower_who", _OLD + " SELECT dst AS id, arg_max(src, (p_size, src)) AS follower, max(p_size) AS oldest_age FROM e JOIN part ON p_partkey = src GROUP BY dst")
def _(spark, d):
    return G.oldest_follower(_flow(spark, d), with_who=True)


@query("w_g24_oldest_all", _OLD + ", f AS (SELECT dst AS id, max(p_size) AS oldest_age FROM e JOIN part ON p_partkey = src GROUP BY dst) SELECT p_partkey AS id, oldest_age FROM part LEFT JOIN f ON id = p_partkey")
def _(spark, d):
    return G.oldest_follower(_flow(spark, d), include_missing=True)


@query("w_g25_mask", f"WITH e AS ({T.SQL['pair_basket']}) SELECT src, dst FROM e WHERE src IN (SELECT p_partkey FROM part WHERE p_size > 25) AND dst IN (SELECT p_partkey FROM part WHERE p_size > 25)")
def _(spark, d):
    return _graph("pair_basket")(spark, d).mask_vertices(keep=T.load(spark, d, "part").filter("p_size > 25").select(F.col("p_partkey").alias("id"))).edges


@query("w_g26_mask_graph", f"SELECT src, dst FROM ({T.SQL['pair_basket']}) INTERSECT SELECT least(src, dst), greatest(src, dst) FROM ({T.SQL['basket_flow']}) WHERE src < dst")
def _(spark, d):
    return _graph("pair_basket")(spark, d).mask(G.PropertyGraph.from_edges(T.basket_flow(spark, d).filter("src < dst"))).edges


@query("w_g27_subgraph", f"WITH e AS (SELECT * FROM ({T.SQL['trade']}) WHERE src <> dst) SELECT * FROM e WHERE w > (SELECT median(w) FROM e)")
def _(spark, d):
    """Edges heavier than the median one."""
    g = _graph("trade")(spark, d).without_loops()
    return g.subgraph(edge=F.col("w") > g.edges.agg(F.median("w").alias("m")).first()["m"]).edges


@query("w_g28_structural", f"WITH e AS ({T.SQL['basket_flow']}), u AS (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e) SELECT src, dst, count(*) AS n FROM u WHERE src <> dst GROUP BY ALL")
def _(spark, d):
    g = _graph("basket_flow")(spark, d)
    return G.PropertyGraph(g.vertices, g.edges.unionByName(g.reverse().edges)).without_loops().group_edges().edges


for _how in ("broadcast", "two_join", "routed", "or_join"):

    @query(f"w_g29_triplets_{_how}", f"SELECT src, dst, w, a.n_name AS src_name, b.n_name AS dst_name FROM ({T.SQL['trade']}) LEFT JOIN nation a ON src = a.n_nationkey AND a.n_nationkey > 2 LEFT JOIN nation b ON dst = b.n_nationkey AND b.n_nationkey > 2")
    def _(spark, d, how=_how):
        nations = T.load(spark, d, "nation").filter("n_nationkey > 2").select(F.col("n_nationkey").cast("bigint").alias("id"), F.col("n_name").alias("name"))
        t = G.triplets(G.PropertyGraph(nations, T.trade(spark, d)), how)
        return t.select("edge.src", "edge.dst", "edge.w", F.col("src.name").alias("src_name"), F.col("dst.name").alias("dst_name"))


@query("w_g30_degrees", _with("user_succession", "x AS (SELECT 1) SELECT id, (SELECT count(*) FROM e WHERE dst = id) AS in_deg, (SELECT count(*) FROM e WHERE src = id) AS out_deg FROM v"))
def _(spark, d):
    return _graph("user_succession")(spark, d).degrees()


@query(
    "w_g31_overwrite",
    _with(
        "pair_basket",
        """u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), r AS (SELECT 0 AS k, id, id AS label FROM v UNION ALL
  SELECT x.k + 1, x.id, max(y.label) FROM r x JOIN u ON u.dst = x.id JOIN r y ON y.id = u.src WHERE x.k < 7 GROUP BY x.k, x.id) SELECT id, label AS component FROM r WHERE k = 7""",
    ),
)
def _(spark, d):
    return S.connected_components(_graph("pair_basket")(spark, d), mode="overwrite", max_iter=7).state.select("id", "component")


@query("w_g32_hops", _with("pair_basket", "u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), h AS (SELECT max(id) AS id, 0 AS n FROM v UNION SELECT u.dst, n + 1 FROM h JOIN u ON u.src = h.id WHERE n < 60) SELECT v.id, min(n)::BIGINT AS hops FROM v LEFT JOIN h ON v.id = h.id GROUP BY v.id"))
def _(spark, d):
    g = _graph("pair_basket")(spark, d).symmetrize()
    return S.hop_distance(g, [g.vertices.agg(F.max("id")).first()[0]]).state.select("id", "hops")


_LABEL_ROUNDS = ", ".join(
    f"""s{k} AS MATERIALIZED (SELECT s.id, coalesce(w.label, s.label) AS label FROM s{k - 1} s LEFT JOIN (SELECT u.dst AS id, p.label, count(*) AS n FROM u JOIN s{k - 1} p ON p.id = u.src GROUP BY u.dst, p.label
      QUALIFY row_number() OVER (PARTITION BY u.dst ORDER BY count(*) DESC, p.label) = 1) w USING (id))"""
    for k in range(1, 6)
)


def _core_sql(edges: str, k: int, rounds: int) -> str:
    """Peeled ``rounds`` times; no vertex is left to peel by then on the given tables."""
    weak = lambda r: f"(SELECT id FROM (SELECT src AS id FROM c{r} UNION ALL SELECT dst FROM c{r}) GROUP BY id HAVING count(*) >= {k})"
    peeled = ", ".join(f"c{r} AS MATERIALIZED (SELECT * FROM c{r - 1} WHERE src IN {weak(r - 1)} AND dst IN {weak(r - 1)})" for r in range(1, rounds + 1))
    return _with(edges, f"c0 AS (SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM e WHERE src <> dst), {peeled} SELECT src AS id FROM c{rounds} UNION SELECT dst FROM c{rounds}")


@query("w_g33_labels", _with("purchase_error", f"u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), s0 AS (SELECT id, id AS label FROM v), {_LABEL_ROUNDS} SELECT id, label FROM s5"))
def _(spark, d):
    return S.label_propagation(_graph("purchase_error")(spark, d), 5)


@query("w_g34_kcore", _core_sql("user_succession", 3, 8))
def _(spark, d):
    return S.k_core(_graph("user_succession")(spark, d), 3)


@query("w_g34_kcore_sparse", _core_sql("pair_basket", 2, 40))
def _(spark, d):
    return S.k_core(_graph("pair_basket")(spark, d), 2)


# placement ------------------------------------------------------------------------------------------------------------


@query(
    "w_g35_hub_components",
    "WITH c AS (SELECT event_type, -1 - min(event_id) AS id, max(event_id) AS component FROM events GROUP BY event_type) SELECT event_id AS id, component FROM events JOIN c USING (event_type) UNION ALL SELECT id, component FROM c",
)
def _(spark, d):
    """A handful of hubs that hold all edges: their edges are dealt out by a salt, and what they are sent is folded before it moves."""
    return S.connected_components(G.PropertyGraph.from_edges(T.type_hubs(spark, d)), method="spread", salt=8).state.select("id", "component")


@query("w_s01_partition_measures")
def _(spark, d):
    e = T.user_succession(spark, d)
    out = None
    for how in ("source_1d", "target_1d", "pair_hash", "canonical_pair", "grid_2d", "degree_hash"):
        r = P.report(e, 16, how)
        out = r if out is None else out.unionByName(r)
    return out


@query("w_s01_partition_graphs")
def _(spark, d):
    """All strategies on a Zipf, a dense and a sparse graph in 16 and 64 parts, with the part of edges that the edge-cut baseline would cut."""
    made = {"doc_token": T.doc_words, "user_succession": T.user_succession, "pair_basket": T.pair_basket}
    out = []
    for name, f in made.items():
        with scratch(spark) as top:  # read several times: what is made distinct or split moves and is split once
            f(spark, d).write.parquet(f"{top}/{name}")
            e = spark.read.parquet(f"{top}/{name}")
            out.append(P.reports(T.word_edges(e) if f is T.doc_words else e, (16, 64)).select(F.lit(name).alias("graph"), "*"))
    return reduce(DataFrame.unionByName, out)


def _slot_sql(c: str, n: int) -> str:
    return f"({c}) * 2654435761 % 4294967296 % {n}"


def _places(parts: int, rows: int) -> dict[str, str]:
    one = {
        "source_1d": "src", "target_1d": "dst", "pair_hash": "src * 31 + dst", "canonical_pair": "least(src, dst) * 31 + greatest(src, dst)", "degree_hash": "CASE WHEN a.n <= b.n THEN src ELSE dst END",
    }
    return {how: _slot_sql(c, parts) for how, c in one.items()} | {"grid_2d": f"({_slot_sql('src', rows)}) * {parts // rows} + {_slot_sql('dst', parts // rows)}"}


_PLACES = _places(16, 4)


def _places_sql(edges: str, parts: int, rows: int) -> str:
    return (
        f"WITH e AS ({T.SQL[edges]}), g AS (SELECT id, count(*) AS n FROM (SELECT src AS id FROM e UNION ALL SELECT dst FROM e) GROUP BY id), p AS ("
        + " UNION ALL ".join(f"SELECT '{how}' AS strategy, src, dst, {pid} AS pid FROM e JOIN g a ON a.id = src JOIN g b ON b.id = dst" for how, pid in _places(parts, rows).items())
        + "), r AS (SELECT strategy, src AS id, pid FROM p UNION SELECT strategy, dst, pid FROM p), m AS (SELECT strategy, max(n) AS max_edges FROM (SELECT strategy, pid, count(*) AS n FROM p GROUP BY ALL) GROUP BY strategy) "
        f"SELECT strategy, {parts}::BIGINT AS parts, count(DISTINCT id) AS vertices, count(*) AS replicas, max_edges FROM r JOIN m USING (strategy) GROUP BY strategy, max_edges"
    )


for _name, _edges, _parts, _rows in (("w_s01_partition_exact", "user_succession", 16, 4), ("w_s01_exact_sparse", "pair_basket", 64, 8)):

    @query(_name, _places_sql(_edges, _parts, _rows))
    def _(spark, d, edges=_edges, parts=_parts):
        """Placement measures under an arithmetic hash that SQL can repeat."""
        e = getattr(T, edges)(spark, d)
        return reduce(DataFrame.unionByName, (P.report(e, parts, how, exact=True) for how in _PLACES))


@query("w_s02_routing", f"WITH e AS (SELECT *, ((src * 2654435761) % 4294967296 % 4) * 4 + (dst * 2654435761) % 4294967296 % 4 AS pid FROM ({T.SQL['trade']})) SELECT src AS id, pid::INTEGER AS pid FROM e UNION SELECT dst, pid::INTEGER FROM e")
def _(spark, d):
    return P.routing(P.assign(T.trade(spark, d), 16, "grid_2d", exact=True))


# matrices ---------------------------------------------------------------------------------------------------------------

_LOCAL = np.array([[(7 * k + 3 * m) % 11 - 5 for m in range(8)] for k in range(64)], np.float64)
_ROWLOCAL = "WITH x AS (SELECT vec_id AS i, unnest(embedding)::DOUBLE AS v, unnest(range(64)) AS k FROM embeddings) SELECT i, m, round(sum(v * ((7 * k + 3 * m) % 11 - 5)), 6) AS v FROM x, (SELECT unnest(range(8))::INTEGER AS m) GROUP BY i, m"
for _kernel in ("level3", "level2", "level1", "expr"):

    @query(f"w_m01_row_local_{_kernel}", _ROWLOCAL)
    def _(spark, d, kernel=_kernel):
        return D.row_times_local(T.embedding_rows(spark, d), _LOCAL, kernel).select("i", F.posexplode("row").alias("m", "v")).select("i", "m", F.round("v", 6).alias("v"))


_SQUARE = f"WITH s AS ({T.SQL['supply']}) SELECT a.i, b.i AS j, sum(a.v * b.v) AS v FROM s a JOIN s b ON a.j = b.j GROUP BY a.i, b.i"
for _how in ("join", "broadcast", "salted"):

    @query(f"w_m03_coord_product_{_how}", _SQUARE)
    def _(spark, d, how=_how):
        s = T.supply(spark, d)
        return C.multiply(s, C.transpose(s), strategy=how)


@query("w_m04_coord_rect", "SELECT l_suppkey AS i, regexp_extract(p_brand, '([0-9]+)', 1)::BIGINT AS j, sum(l_quantity)::DOUBLE AS v FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL")
def _(spark, d):
    brand = T.load(spark, d, "part").select(F.col("p_partkey").alias("i"), F.regexp_extract("p_brand", "([0-9]+)", 1).cast("bigint").alias("j"), F.lit(1.0).alias("v"))
    return C.multiply(T.supply(spark, d), brand, strategy="broadcast")


_CELLS = "WITH p AS (SELECT (p_partkey + 99) % 100 + 1 AS p, sum(p_size)::BIGINT AS v FROM part GROUP BY 1)"


@query("w_m05_sample10", _CELLS + ", a AS (SELECT (p - 1) // 10 AS i, (p - 1) % 10 AS j, v FROM p WHERE (37 * p) % 100 < 20), b AS (SELECT (p - 1) // 10 AS i, (p - 1) % 10 AS j, v FROM p WHERE (53 * p + 11) % 100 < 20) SELECT a.i, b.j, sum(a.v * b.v)::BIGINT AS v FROM a JOIN b ON a.j = b.i GROUP BY ALL")
def _(spark, d):
    """All parts fall into the 100 cells of a small matrix by their keys, weighted by their sizes; of each side 20 cells are filled."""
    p = T.load(spark, d, "part").groupBy(((F.col("p_partkey") + 99) % 100 + 1).alias("p")).agg(F.sum("p_size").cast("bigint").alias("v"))
    cells = p.select(F.floor((F.col("p") - 1) / 10).alias("i"), ((F.col("p") - 1) % 10).alias("j"), "v", "p")
    return C.multiply(cells.filter("(37 * p) % 100 < 20"), cells.filter("(53 * p + 11) % 100 < 20"))


@query("w_m06_cancel", f"WITH w AS ({T.SQL['trade']}), s AS (SELECT src AS i, dst AS j, w AS v FROM w UNION ALL SELECT dst, src, -w FROM w) SELECT i, sum(v) AS v FROM s GROUP BY i HAVING sum(v) <> 0")
def _(spark, d):
    w = T.trade(spark, d).select(F.col("src").alias("i"), F.col("dst").alias("j"), F.col("w").alias("v"))
    return C.matvec(C.add(w, C.transpose(w), -1.0)).filter("v <> 0")


@query("w_m07_minplus", f"WITH w AS ({T.SQL['trade']}) SELECT a.src AS i, b.dst AS j, min(a.w + b.w) AS v FROM w a JOIN w b ON a.dst = b.src GROUP BY ALL")
def _(spark, d):
    w = T.trade(spark, d).select(F.col("src").alias("i"), F.col("dst").alias("j"), F.col("w").alias("v"))
    return C.multiply(w, w, semiring="min_plus")


for _how in ("grid", "replicate", "pruned", "join"):

    @query(f"w_m08_block_gram_{_how}", "SELECT a.vec_id AS i, b.vec_id AS j, round(list_inner_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 5) AS v FROM embeddings a, embeddings b WHERE a.vec_id < 20")
    def _(spark, d, how=_how):
        rows = D.rows_to_blocks(T.embedding_rows(spark, d), 24)
        some = D.rows_to_blocks(T.embedding_rows(spark, d).filter("i < 20"), 24)
        return D.blocks_to_entries(D.block_multiply(some, D.transpose_blocks(rows), how), 24).select("i", "j", F.round("v", 5).alias("v"))


@query("w_m09_block_supply", _SQUARE)
def _(spark, d):
    s = T.supply(spark, d)
    rows, cols = T.supply_sizes(spark, d)
    filled = T.load(spark, d, "lineitem").count()  # at most
    a = D.entries_to_blocks(s, rows, cols, 128, sparse=filled < D.DENSE_FROM * rows * cols)
    shape = (-(-rows // 128), max(1, -(-cols // 128)), -(-rows // 128), 128 * 128)
    return D.blocks_to_entries(D.block_multiply(a, D.transpose_blocks(a), "join", shape=shape, filled=filled), 128)


@query("w_m12_matvec", "SELECT l_suppkey AS i, sum(l_quantity)::DOUBLE AS v FROM lineitem GROUP BY ALL")
def _(spark, d):
    return C.matvec(T.supply(spark, d))


@query("w_c12_pair_products", f"WITH s AS ({T.SQL['supply']}) SELECT count(*) AS pairs FROM s a JOIN s b ON a.j = b.j")
def _(spark, d):
    s = T.supply(spark, d)
    return C.pair_products(s, C.transpose(s))


# surrounding operators ------------------------------------------------------------------------------------------------

_TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@query("o_scan_counts", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in _TABLES))
def _(spark, d):
    out = None
    for t in _TABLES:
        r = T.load(spark, d, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = r if out is None else out.unionByName(r)
    return out


@query("o_project_filter", "SELECT l_orderkey, l_partkey, l_quantity, l_returnflag, round(l_extendedprice * (1 - l_discount), 4) AS price FROM lineitem WHERE l_quantity >= 30 AND l_returnflag IN ('A', 'R')")
def _(spark, d):
    return T.load(spark, d, "lineitem").filter("l_quantity >= 30 AND l_returnflag IN ('A', 'R')").select("l_orderkey", "l_partkey", "l_quantity", "l_returnflag", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("price"))


for _how in ("merge", "shuffle_hash", "broadcast"):

    @query(f"o_join_{_how}", "SELECT c_mktsegment AS segment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL")
    def _(spark, d, how=_how):
        j = T.load(spark, d, "orders").join(T.load(spark, d, "customer").hint(how), F.col("o_custkey") == F.col("c_custkey"))
        return j.groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


for _how, _sql in (("left_semi", "IN"), ("left_anti", "NOT IN")):

    @query(f"o_join_{_how[5:]}", f"SELECT o_orderkey FROM orders WHERE o_orderkey {_sql} (SELECT l_orderkey FROM lineitem)")
    def _(spark, d, how=_how):
        return T.load(spark, d, "orders").join(T.load(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), how).select("o_orderkey")


@query("o_join_interval", "SELECT a.event_id AS view_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def _(spark, d):
    """Range join by six-hour cells: a view meets purchases of its own cell and the next."""
    ev = T.load(spark, d, "events").select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").cast("double").alias("s"))
    cell = F.floor(F.col("s") / 21600)
    a = ev.filter("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("s").alias("s1"), F.explode(F.array(cell, cell + 1)).alias("cell"))
    b = ev.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("s").alias("s2"), cell.alias("cell"))
    return a.join(b, ["user_id", "cell"]).filter("s2 > s1 AND s2 <= s1 + 21600").select("view_id", "purchase_id")


@query("o_join_asof", "SELECT b.event_id AS purchase_id, a.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') b ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') a ON a.user_id = b.user_id AND a.ts <= b.ts")
def _(spark, d):
    """One window over both kinds: the last view at or before each purchase."""
    ev = T.load(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return ev.withColumn("view_id", last).filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "view_id")


@query("o_agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity)::DOUBLE AS qty, round(avg(l_extendedprice), 4) AS avg_price, min(l_tax) AS lo, max(l_tax) AS hi FROM lineitem GROUP BY ALL")
def _(spark, d):
    return T.load(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("double").alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("avg_price"), F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi"))


@query("o_agg_cube", "SELECT l_returnflag, l_linestatus, sum(l_quantity)::DOUBLE AS qty FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _(spark, d):
    return T.load(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").cast("double").alias("qty"))


@query("o_agg_rollup", "SELECT l_returnflag, l_linestatus, sum(l_quantity)::DOUBLE AS qty FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def _(spark, d):
    return T.load(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").cast("double").alias("qty"))


@query("o_win_rank", "SELECT o_custkey, o_orderkey, row_number() OVER w AS place FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)")
def _(spark, d):
    return T.load(spark, d, "orders").select("o_custkey", "o_orderkey", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")).cast("bigint").alias("place"))


@query("o_win_lead", "SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events QUALIFY dst IS NOT NULL")
def _(spark, d):
    return T.event_chain(spark, d)


@query("o_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def _(spark, d):
    return T.load(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@query("o_set_except", "SELECT n_nationkey AS id FROM nation EXCEPT SELECT s_nationkey FROM supplier WHERE s_acctbal > 9000")
def _(spark, d):
    return T.load(spark, d, "nation").select(F.col("n_nationkey").alias("id")).exceptAll(T.load(spark, d, "supplier").filter("s_acctbal > 9000").select("s_nationkey").distinct())


@query("o_fn_json", "SELECT event_type, sum(json_extract(props, '$.k')::BIGINT)::BIGINT AS k FROM events GROUP BY ALL")
def _(spark, d):
    return T.load(spark, d, "events").groupBy("event_type").agg(F.sum(F.from_json("props", "k BIGINT")["k"]).alias("k"))


@query("o_doc_dups", "SELECT size, count(*) AS n FROM (SELECT count(*) AS size FROM documents GROUP BY text) GROUP BY size")
def _(spark, d):
    return T.load(spark, d, "documents").groupBy(F.sha2("text", 256).alias("h"), F.xxhash64("text").alias("x")).agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("n"))


@query("st_tumbling", "SELECT epoch(date_trunc('hour', ts))::BIGINT AS start_s, user_id, count(*) AS n FROM events GROUP BY ALL")
def _(spark, d):
    return E.tumbling(spark, d)


@query("st_components", _with("pair_basket", _SPREAD.format(rounds=40).replace("greatest", "least").replace("max(y", "min(y")))
def _(spark, d):
    """Four micro-batches of edges folded into stored components."""
    e = T.pair_basket(spark, d)
    return E.fold_in_turns(E.component_fold(spark), [e.filter(F.pmod(F.xxhash64("src", "dst"), F.lit(4)) == k) for k in range(4)])[0]
