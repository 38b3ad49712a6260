"""Graphs at rest, bucketed by place, and a placed view that is kept up by shipping changed vertices only."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from superstep.operators.graph import PropertyGraph
from superstep.plans import placement
from superstep.plans.lineage import cut, shared_dir


def write_graph(graph: PropertyGraph, parts: int, strategy: str = "grid_2d", path: str | None = None) -> str:
    """Edges as a table bucketed by pid and ordered by src inside, vertices bucketed by id; gives the name that read_graph takes. Joins on these keys then need no exchange."""
    spark, name = graph.edges.sparkSession, f"graph_{uuid.uuid4().hex}"
    top = path or f"{shared_dir(spark)}/{name}"
    placed = placement.assign(graph.edges, parts, strategy).repartition(parts, "pid")
    placed.write.bucketBy(parts, "pid").sortBy("src").option("path", f"{top}/edges").saveAsTable(f"{name}_edges")
    graph.vertices.repartition(parts, "id").write.bucketBy(parts, "id").sortBy("id").option("path", f"{top}/vertices").saveAsTable(f"{name}_vertices")
    return name


def read_graph(spark: SparkSession, name: str) -> PropertyGraph:
    return PropertyGraph(spark.table(f"{name}_vertices"), spark.table(f"{name}_edges"))


@dataclass(frozen=True)
class ReplicatedView:
    """Edges with ``pid`` and the vertex rows that lie beside them."""

    edges: DataFrame
    routing: DataFrame
    rows: DataFrame

    @classmethod
    def build(cls, graph: PropertyGraph, parts: int, strategy: str = "grid_2d") -> ReplicatedView:
        edges = cut(placement.assign(graph.edges, parts, strategy))
        routing = cut(placement.routing(edges))
        return cls(edges, routing, cut(routing.join(graph.vertices, "id")))

    def refresh(self, changed: DataFrame) -> ReplicatedView:
        """Ships the rows of ``changed`` (columns of the vertices) and lays them over the old ones; other rows stay where they are."""
        shipped = cut(self.routing.join(changed, "id").select(*self.rows.columns))
        kept = self.rows.join(shipped.select("id", "pid"), ["id", "pid"], "left_anti")
        return ReplicatedView(self.edges, self.routing, cut(kept.unionByName(shipped)))

    def triplets(self) -> DataFrame:
        """``edge, src, dst`` as structs; an edge whose end has no row stays, with a null there."""
        side = lambda c: self.rows.select("pid", F.col("id").alias(c), F.struct("*").dropFields("pid").alias(f"__{c}"))
        names = [c for c in self.edges.columns if c != "pid"]
        return self.edges.join(side("src"), ["pid", "src"], "left").join(side("dst"), ["pid", "dst"], "left").select(F.struct(*names).alias("edge"), F.col("__src").alias("src"), F.col("__dst").alias("dst"))
