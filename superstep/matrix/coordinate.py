"""Matrices as entries (i, j, v): a join on the inner index and a sum for each cell."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Sum and product of each semiring, and the value that is no entry.
SEMIRINGS = {"plus_times": (F.sum, lambda a, b: a * b), "min_plus": (F.min, lambda a, b: a + b), "max_plus": (F.max, lambda a, b: a + b), "or_and": (F.max, lambda a, b: F.least(a, b))}
#: Entries up to which a side is broadcast.
BROADCAST_ENTRIES = 2_000_000


def entries(df: DataFrame, duplicates: str = "sum") -> DataFrame:
    """One entry a cell: duplicates are summed, or an error."""
    if duplicates == "error" and df.groupBy("i", "j").count().filter("count > 1").limit(1).count():
        raise ValueError("a cell has two entries")
    return df.groupBy("i", "j").agg(F.sum("v").alias("v"))


def multiply(a: DataFrame, b: DataFrame, drop_zeros: bool = True, strategy: str = "join", semiring: str = "plus_times", salt: int = 8, a_cols: int | None = None, b_rows: int | None = None) -> DataFrame:
    """The product's entries. ``broadcast``: b goes to every executor, if it has at most ``BROADCAST_ENTRIES``; ``salted``: a's entries of each inner index are dealt over ``salt`` tasks and all of b's entries copied to each, so it is for a small b."""
    if a_cols is not None and b_rows is not None and a_cols != b_rows:
        raise ValueError(f"inner dimensions {a_cols} and {b_rows}")
    fold, times = SEMIRINGS[semiring]
    left, right = a.select(F.col("i"), F.col("j").alias("k"), F.col("v").alias("va")), b.select(F.col("i").alias("k"), F.col("j"), F.col("v").alias("vb"))
    keys = ["k"]
    if strategy == "salted":
        left = left.withColumn("salt", F.pmod(F.xxhash64("i"), F.lit(salt)).cast("int"))
        right = right.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
        keys = ["k", "salt"]
    small = strategy == "broadcast" and b.limit(BROADCAST_ENTRIES + 1).count() <= BROADCAST_ENTRIES  # beyond, it is joined
    joined = left.join(F.broadcast(right) if small else right, keys)
    out = joined.select("i", "j", times(F.col("va"), F.col("vb")).alias("p")).groupBy("i", "j").agg(fold("p").alias("v"))
    return out.filter("v <> 0") if drop_zeros and semiring == "plus_times" else out


def pair_products(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row ``pairs``: how many products a join will make, from two counts."""
    n = a.groupBy(F.col("j").alias("k")).agg(F.count("*").alias("x")).join(b.groupBy(F.col("i").alias("k")).agg(F.count("*").alias("y")), "k")
    return n.agg(F.coalesce(F.sum(F.col("x") * F.col("y")), F.lit(0)).alias("pairs"))


def transpose(a: DataFrame) -> DataFrame:
    return a.select(F.col("j").alias("i"), F.col("i").alias("j"), "v")


def add(a: DataFrame, b: DataFrame, scale: float = 1.0, drop_zeros: bool = True) -> DataFrame:
    out = a.unionByName(b.select("i", "j", (F.col("v") * scale).alias("v"))).groupBy("i", "j").agg(F.sum("v").alias("v"))
    return out.filter("v <> 0") if drop_zeros else out


def hadamard(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.join(b.withColumnRenamed("v", "w"), ["i", "j"]).select("i", "j", (F.col("v") * F.col("w")).alias("v"))


def matvec(a: DataFrame, x: DataFrame | None = None) -> DataFrame:
    """``i, v``: a times x (entries i, v), or times ones."""
    rows = a if x is None else a.join(x.select(F.col("i").alias("j"), F.col("v").alias("x")), "j").select("i", (F.col("v") * F.col("x")).alias("v"))
    return rows.groupBy("i").agg(F.sum("v").alias("v"))


def scale(a: DataFrame, by: float) -> DataFrame:
    return a.select("i", "j", (F.col("v") * by).alias("v"))


def part(a: DataFrame, rows: tuple[int, int], cols: tuple[int, int]) -> DataFrame:
    """The sub-matrix of rows and columns from the first up to, not including, the second; indices start at 0 again."""
    inside = (F.col("i") >= rows[0]) & (F.col("i") < rows[1]) & (F.col("j") >= cols[0]) & (F.col("j") < cols[1])
    return a.filter(inside).select((F.col("i") - rows[0]).alias("i"), (F.col("j") - cols[0]).alias("j"), "v")


def gram(a: DataFrame, drop_zeros: bool = True, of: str = "rows") -> DataFrame:
    """a times its transpose, or (``of="columns"``) the transpose times a. Only cells on and above the diagonal are summed; the rest are their mirror."""
    a = a if of == "rows" else transpose(a)
    left, right = a.select("i", F.col("j").alias("k"), F.col("v").alias("va")), a.select(F.col("i").alias("j"), F.col("j").alias("k"), F.col("v").alias("vb"))
    half = left.join(right, "k").filter("i <= j").groupBy("i", "j").agg(F.sum(F.col("va") * F.col("vb")).alias("v"))
    half = half.filter("v <> 0") if drop_zeros else half
    mirrored = F.when(F.col("i") == F.col("j"), F.array(F.struct("i", "j"))).otherwise(F.array(F.struct("i", "j"), F.struct(F.col("j").alias("i"), F.col("i").alias("j"))))
    return half.select(F.explode(mirrored).alias("at"), "v").select("at.i", "at.j", "v")


def register(a: DataFrame, name: str) -> None:
    """A temporary view of the entries for SQL."""
    a.createOrReplaceTempView(name)


def trace(a: DataFrame) -> DataFrame:
    return a.filter("i = j").agg(F.sum("v").alias("v"))


def frobenius(a: DataFrame) -> DataFrame:
    return a.agg(F.sqrt(F.sum(F.col("v") * F.col("v"))).alias("v"))


def rank_by_matrix(edges: DataFrame, vertices: DataFrame, rounds: int, damping: float = 0.85) -> DataFrame:
    """``id, rank`` by repeated products of the transposed share matrix with a vector."""
    from superstep.plans.lineage import cut

    out = edges.groupBy("src").agg(F.count("*").alias("n"))
    shares = cut(edges.join(out, "src").select(F.col("dst").alias("i"), F.col("src").alias("j"), (1 / F.col("n")).alias("v")))
    rank = vertices.select(F.col("id").alias("i"), F.lit(1.0).alias("v"))
    for k in range(rounds):
        got = matvec(shares, rank).withColumnRenamed("v", "got")
        rank = vertices.select(F.col("id").alias("i")).join(got, "i", "left").select("i", ((1 - damping) + damping * F.coalesce("got", F.lit(0.0))).alias("v"))
        rank = cut(rank) if k % 4 == 3 else rank
    return rank.select(F.col("i").alias("id"), F.col("v").alias("rank"))
