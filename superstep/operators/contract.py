"""Connected components by contraction: a logarithmic number of rounds, however long the paths."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superstep.plans.lineage import cut, forget


def _checksum(edges: DataFrame) -> tuple[int, int]:
    r = edges.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)")), F.lit(0)).alias("s")).first()
    return r["n"], int(r["s"])


def star_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 60) -> DataFrame:
    """``id, component`` (the smallest id of the class) for every id that has an edge to another.

    Two local rules in turn: every vertex ties its larger neighbours to the smallest vertex it sees, then its smaller
    neighbours and itself. Each is one partial aggregation and one join by vertex; no list of neighbours is ever built, so a hub
    costs rows, not memory. Ids may be of any type with an order. Self-loops and repeated edges change nothing; edges with a null end are left out.
    """
    e = edges.select(edges[src].alias("src"), edges[dst].alias("dst")).filter("src <> dst").distinct()
    e = cut(e)
    before = _checksum(e)
    for _ in range(max_rounds):
        if before[0] == 0:
            break
        both = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        least = both.groupBy("src").agg(F.least(F.min("dst"), F.col("src")).alias("low"))
        larger = both.filter("dst > src").join(least, "src").select(F.col("dst").alias("src"), F.col("low").alias("dst")).filter("src <> dst").distinct()
        # now every edge goes from a larger to a smaller vertex
        least = larger.groupBy("src").agg(F.min("dst").alias("low"))
        smaller = larger.join(least, "src")
        tied = smaller.filter("dst <> low").select(F.col("dst").alias("src"), F.col("low").alias("dst")).unionByName(least.select("src", F.col("low").alias("dst"))).distinct()
        new = cut(tied)
        after = _checksum(new)
        forget(e)
        e = new
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"not settled after {max_rounds} rounds")
    roots = e.select(F.col("dst").alias("id")).distinct().withColumn("component", F.col("id"))
    return e.select(F.col("src").alias("id"), F.col("dst").alias("component")).unionByName(roots).distinct()
