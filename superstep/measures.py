"""Counted cost and accuracy measures."""

from __future__ import annotations

import re
import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superstep.matrix import coordinate, dense
from superstep.operators.graph import PropertyGraph
from superstep.operators.supersteps import Run
from superstep.plans import placement


def rounds(run: Run) -> list[dict]:
    """Each round's active and stale vertices and residual."""
    return run.rounds


def plan_report(df: DataFrame) -> dict[str, int]:
    """Exchanges, joins by kind and Python nodes in a plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    kinds = ("Exchange hashpartitioning", "BroadcastExchange", "SortMergeJoin", "BroadcastHashJoin", "ShuffledHashJoin", "BroadcastNestedLoopJoin", "InPandas", "InArrow")
    return {k: len(re.findall(k, text)) for k in kinds}


def partition_report(edges: DataFrame, strategy: str, parts: int) -> dict:
    """Replicas a vertex, load balance, and what an edge cut would part."""
    r = placement.report(edges, parts, strategy).first().asDict()
    cut = placement.assign_edge_cut(edges, parts).agg(F.avg(F.col("is_cut").cast("double")).alias("x")).first()["x"]
    return r | {"replication": r["replicas"] / max(1, r["vertices"]), "balance": r["max_edges"] * parts / max(1, edges.count()), "cut_fraction": cut}


def messages(run: Run) -> list[int]:
    """Messages that each round sent, before any was folded."""
    return [r["messages"] for r in run.rounds]


def shuffled(run: Run) -> list[int]:
    """Rows that each round's exchanges wrote: folded messages, and nothing else where edges and states keep their places."""
    return [r["shuffled"] for r in run.rounds]


def vertex_rows_shipped(graph: PropertyGraph, parts: int, strategy: str = "grid_2d") -> int:
    """Vertex rows that routed triplets send to the edges' partitions; two joins send each edge twice instead."""
    return placement.ship(graph.vertices.select("id"), placement.assign(graph.edges, parts, strategy), parts).count()


def max_neighbourhood(graph: PropertyGraph) -> int:
    """The longest list that gathering messages would build."""
    return graph.edges.groupBy("dst").agg(F.count("*").alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).alias("n")).first()["n"]


def pair_products(a: DataFrame, b: DataFrame) -> int:
    return coordinate.pair_products(a, b).first()["pairs"]


def block_copies(a: DataFrame, b: DataFrame) -> int:
    return dense.block_copies(a, b)


def broadcast_bytes(local: np.ndarray) -> int:
    return local.nbytes


def kernel_rate(n: int = 128, kernel: str = "level3") -> float:
    """Multiply-adds a second of a local kernel."""
    a = np.ones((n, n))
    t = time.perf_counter()
    dense.gemm(a, a, kernel)
    return 2 * n**3 / max(1e-9, time.perf_counter() - t)


def error(got: DataFrame, exact: DataFrame, keys: list[str], value: str) -> dict[str, float]:
    """Greatest and summed absolute difference; a missing row counts as zero."""
    d = got.select(*keys, F.col(value).alias("a")).join(exact.select(*keys, F.col(value).alias("b")), keys, "full")
    diff = F.abs(F.coalesce("a", F.lit(0.0)) - F.coalesce("b", F.lit(0.0)))
    return d.agg(F.max(diff).alias("max"), F.sum(diff).alias("l1")).first().asDict()


def same_partition(a: DataFrame, b: DataFrame) -> bool:
    """Whether two labelings (id, component) part the ids alike."""
    pairs = a.select("id", F.col("component").alias("x")).join(b.select("id", F.col("component").alias("y")), "id", "full").select("x", "y").distinct()
    n = pairs.agg(F.count("*").alias("n"), F.count_distinct("x").alias("x"), F.count_distinct("y").alias("y"), F.count(F.when(F.col("x").isNull() | F.col("y").isNull(), 1)).alias("z")).first()
    return n["n"] == n["x"] == n["y"] and not n["z"]


def timed(f: Callable[[], object]) -> tuple[object, float]:
    t = time.perf_counter()
    return f(), time.perf_counter() - t
