"""Placing edges by vertex cut, the routing table, and shipping vertex rows to edge partitions."""

from __future__ import annotations

import math
from collections.abc import Iterable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

from superstep.plans.lineage import scratch


#: Strategies that look at nothing but an edge's ends.
HASHED = ("source_1d", "target_1d", "pair_hash", "canonical_pair", "grid_2d")
#: Vertices of high degree that ``reports`` sends to every task.
HUBS = 100_000


def _slot(c: Column, n: int, exact: bool) -> Column:
    return (c * F.lit(2654435761) % F.lit(1 << 32) % n) if exact else F.pmod(F.xxhash64(c), F.lit(n))


def _rows(parts: int) -> int:
    """Rows of the grid of ``parts`` places."""
    return next(r for r in range(math.isqrt(parts), 0, -1) if parts % r == 0)


def _pid(strategy: str, parts: int, exact: bool) -> Column:
    """The place of an edge by a strategy that looks at nothing but its ends."""
    src, dst = F.col("src"), F.col("dst")
    if strategy in ("source_1d", "target_1d"):
        pid = _slot(src if strategy == "source_1d" else dst, parts, exact)
    elif strategy == "pair_hash":
        pid = _slot(src * 31 + dst, parts, True) if exact else F.pmod(F.xxhash64(src, dst), F.lit(parts))
    elif strategy == "canonical_pair":
        low, high = F.least(src, dst), F.greatest(src, dst)
        pid = _slot(low * 31 + high, parts, True) if exact else F.pmod(F.xxhash64(low, high), F.lit(parts))
    else:
        rows = _rows(parts)
        pid = _slot(src, rows, exact) * (parts // rows) + _slot(dst, parts // rows, exact)
    return pid.cast("int")


def assign(edges: DataFrame, parts: int, strategy: str = "grid_2d", exact: bool = False) -> DataFrame:
    """Adds ``pid``: one of ``parts`` places for each edge. ``exact`` uses an arithmetic hash that SQL can repeat (small non-negative ids).

    ``source_1d``, ``target_1d``; ``pair_hash``, ``canonical_pair``; ``grid_2d`` (a vertex is in at most one row and one column of the grid);
    ``degree_hash`` (by the end with the lower degree, so hubs are cut); ``greedy_local`` (each task places its edges where their ends already are, the least loaded place first).
    """
    src, dst = F.col("src"), F.col("dst")
    if strategy in HASHED:
        return edges.withColumn("pid", _pid(strategy, parts, exact))
    if strategy == "degree_hash":
        deg = edges.select(F.explode(F.array("src", "dst")).alias("v")).groupBy("v").agg(F.count("*").alias("d"))
        end = lambda c: deg.select(F.col("v").alias(c), F.col("d").alias(f"__{c}"))
        both = edges.join(end("src"), "src").join(end("dst"), "dst")
        return both.withColumn("pid", _slot(F.when(F.col("__src") <= F.col("__dst"), src).otherwise(dst), parts, exact).cast("int")).select(*edges.columns, "pid")
    if strategy == "greedy_local":
        return _greedy(edges, parts)
    raise ValueError(strategy)


def _greedy(edges: DataFrame, parts: int) -> DataFrame:
    """Every task knows only the edges of its own range, in order, so a task that runs again places them alike; it holds one bit set a vertex it saw."""

    def place(batches: Iterable[pd.DataFrame]):
        load, seen = [0] * parts, {}
        for b in batches:
            out = []
            for s, d in zip(b["src"], b["dst"], strict=True):
                x, y = seen.get(s, 0), seen.get(d, 0)
                want = (x & y) or (x | y)
                p = min((k for k in range(parts) if want >> k & 1) if want else range(parts), key=load.__getitem__)
                if want and load[p] > min(load) + 1 + sum(load) // (4 * parts):  # full: evenness comes first
                    p = min(range(parts), key=load.__getitem__)
                load[p] += 1
                seen[s], seen[d] = seen.get(s, 0) | 1 << p, seen.get(d, 0) | 1 << p
                out.append(p)
            yield b.assign(pid=np.array(out, "int32"))

    schema = StructType([*edges.schema.fields, StructField("pid", IntegerType())])
    return edges.repartition(max(parts, 2), "src").sortWithinPartitions(*edges.columns).mapInPandas(place, schema)


def assign_edge_cut(edges: DataFrame, parts: int) -> DataFrame:
    """The baseline: vertices are placed, an edge lives with its source and is cut when its ends part."""
    own = lambda c: F.pmod(F.xxhash64(c), F.lit(parts)).cast("int")
    return edges.withColumn("owner", own("src")).withColumn("is_cut", own("src") != own("dst"))


def routing(placed: DataFrame) -> DataFrame:
    """``id, pid``: where each vertex is needed."""
    return placed.select(F.explode(F.array("src", "dst")).alias("id"), "pid").distinct()


def ship(vertices: DataFrame, placed: DataFrame, parts: int) -> DataFrame:
    """``pid, id`` and vertex columns, at the edge partitions that need them: vertex rows move, edges don't."""
    return routing(placed).join(vertices, "id").repartition(parts, "pid")


def report(edges: DataFrame, parts: int, strategy: str, exact: bool = False) -> DataFrame:
    """``strategy, parts, vertices, replicas, max_edges``: how often vertices are cut and how even the load is."""
    placed = assign(edges, parts, strategy, exact)
    r = routing(placed).agg(F.count_distinct("id").alias("vertices"), F.count("*").alias("replicas"))
    load = placed.groupBy("pid").agg(F.count("*").alias("n")).agg(F.max("n").alias("max_edges"))
    return r.crossJoin(load).select(F.lit(strategy).alias("strategy"), F.lit(parts).cast("bigint").alias("parts"), "vertices", "replicas", "max_edges")  # one row each


def reports(edges: DataFrame, parts: tuple[int, ...], exact: bool = False) -> DataFrame:
    """What ``report`` says of the hashed strategies and ``degree_hash`` for each of ``parts``, and the part of edges that the edge-cut baseline would cut.

    No edge is moved to be measured. A vertex's places are the bits of one number, which tasks fold before they send it, and places in fewer parts are read off those in the most (a multiple, 64 at most).
    For ``degree_hash`` edges meet the degrees of their ends: where ``src_n`` is a source's degree (``edges`` may have it, if no source is a target), only edges to targets of low degree move, the ``HUBS`` largest come to all tasks.
    """
    most, spark = max(parts), edges.sparkSession
    shape = lambda n: (_rows(n), n // _rows(n))
    if most > 64 or any(a % b for n in parts for a, b in zip((most, *shape(most)), (n, *shape(n)), strict=True)):
        raise ValueError("parts must divide the largest of them, at most 64, in rows and columns too")

    def folded(n: int, how: str) -> list[int]:
        """The place among ``n`` for each place among ``most``."""
        cols, to_rows, to_cols = shape(most)[1], *shape(n)
        return [(p // cols % to_rows) * to_cols + p % cols % to_cols if how == "grid_2d" else p % n for p in range(most)]

    def places(mask: str, n: int, how: str) -> Column:
        """How many places among ``n`` the bits of ``mask`` stand for."""
        if n == most:
            return F.bit_count(mask)
        to = folded(n, how)
        bits = lambda q: sum(1 << p for p in range(most) if to[p] == q)
        signed = lambda x: x - (1 << 64) if x >> 63 else x
        return sum(((F.col(mask).bitwiseAND(F.lit(signed(bits(q))).cast("bigint")) != 0).cast("int") for q in range(n)), F.lit(0))

    own = lambda c, n: F.pmod(F.xxhash64(c), F.lit(n))
    bit = lambda c: F.expr(f"shiftleft(1L, {c})")
    ends = lambda x, keep: x.unpivot(keep, ["src", "dst"], "end", "id")
    placed = edges.select("src", "dst", *(_pid(how, most, exact).alias(how) for how in HASHED))
    with scratch(spark) as top:
        sums = ends(placed, list(HASHED)).groupBy("id").agg(F.count("*").alias("n"), F.count_if(F.col("end") == "src").alias("n_out"), *(F.bit_or(bit(how)).alias(how) for how in HASHED))
        sums.write.parquet(top)
        vertices = spark.read.parquet(top)
        found = vertices.agg(F.count("id").alias("vertices"), *(F.sum(places(how, n, how)).alias(f"{how}:{n}") for how in HASHED for n in parts)).first()
        replicas = {(how, n): found[f"{how}:{n}"] or 0 for how in HASHED for n in parts}

        cut = [F.when(own("src", n) != own("dst", n), F.lit(len(HASHED) * most + k)).alias(f"cut{n}") for k, n in enumerate(parts)]
        counted = placed.select(*((F.col(how) + k * most).alias(how) for k, how in enumerate(HASHED)), *cut)
        at = {r["at"]: r["n"] for r in counted.unpivot([], counted.columns, "what", "at").groupBy("at").agg(F.count("*").alias("n")).collect()}
        loads = {how: {p: at.get(k * most + p, 0) for p in range(most)} for k, how in enumerate(HASHED)}
        total = sum(loads["source_1d"].values())
        cuts = {n: at.get(len(HASHED) * most + k, 0) / total if total else None for k, n in enumerate(parts)}

        both = _with_degrees(edges.filter("src IS NOT NULL AND dst IS NOT NULL"), vertices.filter("id IS NOT NULL"))
        owned = both.select("src", "dst", F.when(F.col("src_n") <= F.col("dst_n"), "src").otherwise("dst").alias("owner"))
        owned = owned.withColumn("pid", _slot(F.when(F.col("owner") == "src", F.col("src")).otherwise(F.col("dst")), most, exact).cast("int"))
        masks = ends(owned, ["owner", "pid"]).groupBy("id").agg(F.bit_or(bit("pid")).alias("mask"), F.count_if(F.col("end") == F.col("owner")).alias("owned"))
        by_slot = masks.groupBy(_slot(F.col("id"), most, exact).cast("int").alias("pid")).agg(F.count("*").alias("vertices"), F.sum("owned").alias("owned"), *(F.sum(places("mask", n, "degree_hash")).alias(f"{n}") for n in parts)).collect()
    loads["degree_hash"] = {r["pid"]: r["owned"] for r in by_slot}
    replicas |= {("degree_hash", n): sum(r[f"{n}"] for r in by_slot) for n in parts}
    seen = {how: found["vertices"] for how in HASHED} | {"degree_hash": sum(r["vertices"] for r in by_slot)}

    def largest(how: str, n: int) -> int | None:
        to, load = folded(n, how), [0] * n
        for p, x in loads[how].items():
            load[to[p]] += x
        return max(load) or None

    rows = [(how, n, seen[how], replicas[how, n], largest(how, n), cuts[n]) for n in parts for how in (*HASHED, "degree_hash")]
    return spark.createDataFrame(rows, "strategy string, parts bigint, vertices bigint, replicas bigint, max_edges bigint, edge_cut double")


def _with_degrees(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Edges with ``src_n`` and ``dst_n``. ``vertices``: ``id, n, n_out``, without a null id."""
    deg = lambda c, some: vertices.filter(some).select(F.col("id").alias(c), F.col("n").alias(f"{c}_n"))
    targets = deg("dst", "n > n_out")
    if "src_n" not in edges.columns:
        return edges.select("src", "dst").join(deg("src", "n_out > 0"), "src").join(targets, "dst")
    sizes = {r["b"]: r["k"] for r in targets.groupBy((F.length(F.bin("dst_n")) - 1).alias("b")).agg(F.count("*").alias("k")).collect()}
    low = next(b for b in range(64) if sum(k for c, k in sizes.items() if c >= b) <= HUBS)  # hubs: a degree of 2^low or more
    hubs = F.broadcast(targets.filter(F.col("dst_n") >= 1 << low))
    edges = edges.select("src", "dst", "src_n")
    near = edges.join(hubs, "dst")
    if not any(b < low for b in sizes):
        return near
    return near.unionByName(edges.join(hubs.select("dst"), "dst", "left_anti").join(targets.filter(F.col("dst_n") < 1 << low), "dst"))
