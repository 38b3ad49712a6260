"""A property graph over two DataFrames, and the operators that give graphs from graphs."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class PropertyGraph:
    """``vertices``: id and any columns; ``edges``: src, dst and any columns."""

    vertices: DataFrame
    edges: DataFrame

    def __post_init__(self) -> None:
        if "id" not in self.vertices.columns or not {"src", "dst"} <= set(self.edges.columns):
            raise ValueError("vertices need id; edges need src and dst")

    @classmethod
    def from_edges(cls, edges: DataFrame) -> PropertyGraph:
        ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).filter("id IS NOT NULL").distinct()
        return cls(ends, edges)

    def reverse(self) -> PropertyGraph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return PropertyGraph(self.vertices, self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest))

    def symmetrize(self) -> PropertyGraph:
        return PropertyGraph(self.vertices, self.edges.unionByName(self.reverse().edges).distinct())

    def canonical(self) -> PropertyGraph:
        """Each undirected simple edge once, smaller end first."""
        e = self.edges.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).filter("src <> dst").distinct()
        return PropertyGraph(self.vertices, e)

    def without_loops(self) -> PropertyGraph:
        return PropertyGraph(self.vertices, self.edges.filter("src <> dst"))

    def group_edges(self, **agg: Column) -> PropertyGraph:
        return PropertyGraph(self.vertices, self.edges.groupBy("src", "dst").agg(*(c.alias(n) for n, c in (agg or {"n": F.count("*")}).items())))

    def mask_vertices(self, keep: DataFrame | None = None, drop: DataFrame | None = None) -> PropertyGraph:
        """The part on kept (or without dropped) vertices, with the edges between them."""
        how, ids = ("left_semi", keep) if keep is not None else ("left_anti", drop)
        ids = ids.select("id").distinct()
        ends = lambda c: ids.select(F.col("id").alias(c))
        return PropertyGraph(self.vertices.join(ids, "id", how), self.edges.join(ends("src"), "src", how).join(ends("dst"), "dst", how).select(*self.edges.columns))

    def mask(self, other: PropertyGraph) -> PropertyGraph:
        """What is in the other graph too, with this graph's properties."""
        return PropertyGraph(self.vertices.join(other.vertices, "id", "left_semi"), self.edges.join(other.edges, ["src", "dst"], "left_semi"))

    def subgraph(self, vertex: Column | None = None, edge: Column | None = None) -> PropertyGraph:
        kept = PropertyGraph(self.vertices, self.edges if edge is None else self.edges.filter(edge))
        return kept if vertex is None else kept.mask_vertices(keep=self.vertices.filter(vertex))

    def map_vertices(self, **cols: Column) -> PropertyGraph:
        return PropertyGraph(self.vertices.withColumns(cols), self.edges)

    def map_edges(self, **cols: Column) -> PropertyGraph:
        return PropertyGraph(self.vertices, self.edges.withColumns(cols))

    def join_vertices(self, table: DataFrame, how: str = "left") -> PropertyGraph:
        return PropertyGraph(self.vertices.join(table, "id", how), self.edges)

    def map_triplets(self, **cols: Column) -> PropertyGraph:
        """Edges with columns made from ``src.x``, ``edge.x`` and ``dst.x``."""
        made = triplets(self).select("edge.*", *(c.alias(n) for n, c in cols.items()))
        return PropertyGraph(self.vertices, made)

    def outer_join_vertices(self, table: DataFrame) -> PropertyGraph:
        """Vertices of either side; those that only ``table`` has get null properties."""
        return self.join_vertices(table, "full")

    def degrees(self) -> DataFrame:
        """``id, in_deg, out_deg`` for every vertex, one pass over edge ends with partial sums."""
        ends = self.edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("x"))
        sums = ends.groupBy("x.id").agg(F.sum("x.i").alias("in_deg"), F.sum("x.o").alias("out_deg"))
        zero = lambda c: F.coalesce(c, F.lit(0)).cast("bigint").alias(c)
        return self.vertices.select("id").join(sums, "id", "left").select("id", zero("in_deg"), zero("out_deg"))

    def neighbors(self, most: int = 1_000_000) -> DataFrame:
        """``id, neighbors``: sorted ids that edges lead to. A vertex with more than ``most`` edges is an error, not a list that no task can hold."""
        e = self.edges.select("src", "dst").distinct()
        if e.groupBy("src").agg(F.count("*").alias("n")).filter(F.col("n") > most).limit(1).count():
            raise ValueError(f"a vertex has more than {most} neighbours")
        return e.groupBy(F.col("src").alias("id")).agg(F.sort_array(F.collect_list("dst")).alias("neighbors"))

    def register(self, name: str) -> None:
        """Temporary views ``<name>_vertices``, ``<name>_edges`` and ``<name>_triplets`` for SQL."""
        self.vertices.createOrReplaceTempView(f"{name}_vertices")
        self.edges.createOrReplaceTempView(f"{name}_edges")
        triplets(self, "two_join").createOrReplaceTempView(f"{name}_triplets")


def triplets(graph: PropertyGraph, strategy: str = "auto", small_rows: int = 200_000, parts: int = 16, small_mb: int = 64) -> DataFrame:
    """Each edge with the properties of both ends, as ``src``, ``edge``, ``dst`` structs; edges whose end has no row stay, with a null struct.

    ``two_join``: two joins by vertex. ``broadcast``: vertices on every executor. ``routed``: edges are placed by a vertex cut and vertex rows go to them.
    ``or_join``: one join on either end, grouped again (tiny inputs only). ``auto``: broadcast up to ``small_rows`` vertices that by the planner's estimate have at most ``small_mb``, else two_join.
    """
    if strategy == "auto":
        size = int(graph.vertices._jdf.queryExecution().optimizedPlan().stats().sizeInBytes().toString())
        strategy = "broadcast" if size <= small_mb << 20 and graph.vertices.limit(small_rows + 1).count() <= small_rows else "two_join"
    e = graph.edges.select("src", "dst", F.struct(*graph.edges.columns).alias("edge"))
    props = F.struct(*graph.vertices.columns)
    one = lambda c: graph.vertices.select(F.col("id").alias(c), props.alias(f"{c}_v"))
    if strategy == "or_join":
        if graph.edges.limit(10_001).count() > 10_000:
            raise ValueError("or_join is for tiny inputs")
        keyed = e.withColumn("k", F.monotonically_increasing_id())
        v = graph.vertices.select(F.col("id").alias("vid"), props.alias("v"))
        hit = keyed.join(v, (F.col("src") == F.col("vid")) | (F.col("dst") == F.col("vid")), "left")
        found = hit.groupBy("k").agg(F.first("edge").alias("edge"), F.max(F.when(F.col("src") == F.col("vid"), F.col("v"))).alias("src"), F.max(F.when(F.col("dst") == F.col("vid"), F.col("v"))).alias("dst"))
        return found.select("src", "edge", "dst")
    if strategy == "routed":
        from superstep.plans.placement import assign, ship

        placed = assign(graph.edges, parts, "grid_2d").select("pid", "src", "dst", F.struct(*graph.edges.columns).alias("edge")).repartition(parts, "pid")
        seen = ship(graph.vertices.select("id", props.alias("v")), placed, parts)
        for c in ("src", "dst"):
            placed = placed.join(seen.select("pid", F.col("id").alias(c), F.col("v").alias(f"{c}_v")), ["pid", c], "left")
        return placed.select(F.col("src_v").alias("src"), "edge", F.col("dst_v").alias("dst"))
    hint = F.broadcast if strategy == "broadcast" else (lambda x: x.hint("merge"))
    return e.join(hint(one("src")), "src", "left").join(hint(one("dst")), "dst", "left").select(F.col("src_v").alias("src"), "edge", F.col("dst_v").alias("dst"))


def aggregate_messages(graph: PropertyGraph, reduce: Callable[[Column], Column], to_dst: Column | None = None, to_src: Column | None = None, needs: str = "both", where: Column | None = None) -> DataFrame:
    """``id, value``: messages made from triplets, folded at each target. Columns read ``src.x``, ``edge.x``, ``dst.x``.

    ``needs``: ``src`` or ``dst`` if messages read one end only; the other end's join is then left out. Null messages are dropped; the fold is partial before the shuffle.
    """
    if needs == "both":
        t = triplets(graph)
    else:
        props = graph.vertices.select(F.col("id").alias("__v"), F.struct(*graph.vertices.columns).alias(needs))
        e = graph.edges.select(F.col(needs).alias("__v"), F.struct(*graph.edges.columns).alias("edge"))
        t = e.join(props, "__v", "left").drop("__v")
    t = t if where is None else t.filter(where)
    sent = [t.select(F.col(f"edge.{end}").alias("id"), m.alias("message")) for end, m in (("dst", to_dst), ("src", to_src)) if m is not None]
    rows = sent[0] if len(sent) == 1 else sent[0].unionByName(sent[1])
    return rows.filter("message IS NOT NULL").groupBy("id").agg(reduce(F.col("message")).alias("value"))


def oldest_follower(graph: PropertyGraph, age: str = "age", with_who: bool = False, include_missing: bool = False) -> DataFrame:
    """The greatest age among a vertex's in-neighbours; ``with_who``: and the neighbour (ties: the largest id). Vertices with none are left out, or null."""
    made = F.struct(F.col(f"src.{age}").alias("age"), F.col("src.id").alias("who")) if with_who else F.col(f"src.{age}")
    found = aggregate_messages(graph, F.max, to_dst=made, needs="src")
    out = found.select("id", F.col("value.who").alias("follower"), F.col("value.age").alias("oldest_age")) if with_who else found.withColumnRenamed("value", "oldest_age")
    return graph.vertices.select("id").join(out, "id", "left") if include_missing else out
