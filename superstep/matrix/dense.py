"""Row and block matrices: rows times a small local matrix, and block products with local kernels."""

from __future__ import annotations

import math
import struct
from collections.abc import Iterable
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The local matrix is shipped whole; more cells than this are refused.
MAX_LOCAL = 50_000_000
#: Partial products that one task adds up, about, and cells that a task holds of sums not yet sent.
FOLD, HELD_CELLS = 16, 1 << 24
#: From this share of cells filled on, sparse matrices are multiplied as dense blocks.
DENSE_FROM = 0.1
#: Cells of blocks that a task sends at once, and entries of a side that a task of a sparse product takes, about.
SENT_CELLS, TASK_ENTRIES = 1 << 20, 4_000_000
BLOCK = "bi int, bj int, nr int, nc int, data array<double>"
#: Blocks of few filled cells: ``data`` has these only, ``at`` their places (row * nc + column) in any order.
SPARSE_BLOCK = "bi int, bj int, nr int, nc int, at array<int>, data array<double>"


def gemm(a: np.ndarray, b: np.ndarray, kernel: str = "level3") -> np.ndarray:
    """A product by matrix (level3), by column (level2) or by cell (level1)."""
    if kernel == "level3":
        return a @ b
    if kernel == "level2":
        return np.stack([a @ b[:, j] for j in range(b.shape[1])], 1) if b.shape[1] else np.zeros((len(a), 0))
    return np.array([[np.dot(a[i], b[:, j]) for j in range(b.shape[1])] for i in range(len(a))]).reshape(len(a), b.shape[1])


def row_times_local(rows: DataFrame, local: np.ndarray, kernel: str = "level3") -> DataFrame:
    """``i, row`` times a matrix that every executor holds: no shuffle. ``expr`` stays in built-in functions (small matrices)."""
    if local.size > MAX_LOCAL:
        raise ValueError("the local matrix is too large; use a block product")
    if kernel == "expr":
        cells = [F.aggregate(F.zip_with("row", F.array(*map(F.lit, local[:, m].astype(float).tolist())), lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x) for m in range(local.shape[1])]
        return rows.select("i", F.array(*cells).alias("row"))
    held = rows.sparkSession.sparkContext.broadcast(local.astype(np.float64))

    def each(batches: Iterable[pd.DataFrame]):
        for b in batches:
            if len(b):
                yield pd.DataFrame({"i": b["i"], "row": list(gemm(np.stack(b["row"].to_numpy()).astype(np.float64), held.value, kernel))})

    return rows.select("i", "row").mapInPandas(each, "i bigint, row array<double>")


def rows_to_blocks(rows: DataFrame, size: int) -> DataFrame:
    """Dense blocks of ``i, row``; the last ones may be smaller."""

    def build(key, part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("i")
        m = np.stack(part["row"].to_numpy())
        return pd.DataFrame([(key[0], k, len(m), m[:, at : at + size].shape[1], m[:, at : at + size].ravel()) for k, at in enumerate(range(0, m.shape[1], size))], columns=["bi", "bj", "nr", "nc", "data"])

    return rows.withColumn("b", F.floor(F.col("i") / size).cast("int")).groupBy("b").applyInPandas(build, BLOCK)


def entries_to_blocks(a: DataFrame, n_rows: int, n_cols: int, size: int, sparse: bool = False) -> DataFrame:
    """Blocks of entries, dense or (``sparse``) with their filled cells only; blocks without an entry are absent. A task's entries come in order of their blocks, so it holds one unfinished block
    and fills many at once."""
    fill = _filled_cells if sparse else _filled

    def build(batches: Iterable[pa.RecordBatch]):
        rest = None
        for batch in batches:
            now = [batch.column(c).to_numpy(zero_copy_only=False) for c in range(5)]
            now = now if rest is None else [np.concatenate(x) for x in zip(rest, now, strict=True)]
            if len(now[0]):
                last = int(np.argmax((now[0] == now[0][-1]) & (now[1] == now[1][-1])))  # the last block may go on
                yield from fill(*(x[:last] for x in now), n_rows, n_cols, size)
                rest = [x[last:] for x in now]
        if rest is not None:
            yield from fill(*rest, n_rows, n_cols, size)

    place = lambda c: F.floor(F.col(c) / size).cast("int")
    return a.select(place("i").alias("bi"), place("j").alias("bj"), "i", "j", F.col("v").cast("double").alias("v")).repartition("bi", "bj").sortWithinPartitions("bi", "bj").mapInArrow(build, SPARSE_BLOCK if sparse else BLOCK)


def _filled(bi: np.ndarray, bj: np.ndarray, i: np.ndarray, j: np.ndarray, v: np.ndarray, n_rows: int, n_cols: int, size: int):
    """Batches of dense blocks from entries in order of their blocks."""
    if not len(bi):
        return
    starts = np.flatnonzero(np.r_[True, (bi[1:] != bi[:-1]) | (bj[1:] != bj[:-1])])
    ends, step = np.r_[starts[1:], len(bi)], max(1, SENT_CELLS // (size * size))
    for at in range(0, len(starts), step):
        first, stop = starts[at : at + step], ends[at : at + step]
        part = slice(first[0], stop[-1])
        x, y = bi[first].astype(np.int64), bj[first].astype(np.int64)
        nr, nc = np.minimum(size, n_rows - x * size), np.minimum(size, n_cols - y * size)
        cuts = np.r_[0, np.cumsum(nr * nc)]
        of = np.repeat(np.arange(len(first)), stop - first)
        data = np.zeros(cuts[-1])
        np.add.at(data, cuts[of] + (i[part] - x[of] * size) * nc[of] + j[part] - y[of] * size, v[part])
        yield _blocks(["bi", "bj", "nr", "nc"], [x, y, nr, nc], cuts, data)


def _filled_cells(bi: np.ndarray, bj: np.ndarray, i: np.ndarray, j: np.ndarray, v: np.ndarray, n_rows: int, n_cols: int, size: int):
    """A batch of sparse blocks from entries in order of their blocks."""
    if not len(bi):
        return
    new = np.r_[True, (bi[1:] != bi[:-1]) | (bj[1:] != bj[:-1])]
    of, x, y = np.cumsum(new) - 1, bi[new].astype(np.int64), bj[new].astype(np.int64)
    nr, nc = np.minimum(size, n_rows - x * size), np.minimum(size, n_cols - y * size)
    cell, where = np.unique(of * (size * size) + (i - x[of] * size) * nc[of] + j - y[of] * size, return_inverse=True)
    cuts = np.searchsorted(cell, np.arange(len(x) + 1) * (size * size))
    yield _sparse_blocks([x, y, nr, nc], cuts, cell % (size * size), np.bincount(where, v, len(cell)))


def _sparse_blocks(numbers: list, cuts: np.ndarray, at: np.ndarray, data: np.ndarray) -> pa.RecordBatch:
    cuts = pa.array(cuts.astype(np.int32))
    return pa.RecordBatch.from_arrays([*(pa.array(np.asarray(x, np.int32)) for x in numbers), pa.ListArray.from_arrays(cuts, pa.array(at.astype(np.int32))), pa.ListArray.from_arrays(cuts, pa.array(data))], ["bi", "bj", "nr", "nc", "at", "data"])


def _block_cells(batch: pa.RecordBatch) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
    """``bi, bj, nr, nc`` of sparse blocks, and of their cells the block's number in the batch, place and value."""
    numbers = [batch.column(c).to_numpy().astype(np.int64) for c in range(4)]
    of = np.repeat(np.arange(batch.num_rows), np.diff(batch.column(4).offsets.to_numpy()))
    return numbers, of, batch.column(4).flatten().to_numpy().astype(np.int64), batch.column(5).flatten().to_numpy()


def dense_blocks(blocks: DataFrame) -> DataFrame:
    """Blocks with all their cells."""
    if "at" not in blocks.columns:
        return blocks

    def each(batches: Iterable[pa.RecordBatch]):
        for whole in batches:
            for n in range(0, whole.num_rows, 64):
                numbers, of, at, v = _block_cells(whole.slice(n, 64))
                cuts = np.r_[0, np.cumsum(numbers[2] * numbers[3])]
                data = np.zeros(cuts[-1])
                data[cuts[of] + at] = v
                yield _blocks(["bi", "bj", "nr", "nc"], numbers, cuts, data)

    return blocks.select("bi", "bj", "nr", "nc", "at", "data").mapInArrow(each, BLOCK)


def _blocks(names: list[str], numbers: list, cuts: np.ndarray, data: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([*(pa.array(np.asarray(x, np.int32)) for x in numbers), pa.ListArray.from_arrays(pa.array(cuts.astype(np.int32)), pa.array(data))], [*names, "data"])


def blocks_to_entries(blocks: DataFrame, size: int, drop_zeros: bool = True) -> DataFrame:
    if "at" in blocks.columns:
        x = blocks.select("bi", "bj", "nc", F.explode(F.arrays_zip("at", "data")).alias("c")).select("bi", "bj", "nc", "c.at", F.col("c.data").alias("v"))
    else:
        x = blocks.select("bi", "bj", "nc", F.posexplode("data").alias("at", "v"))
    out = x.select((F.col("bi").cast("bigint") * size + F.floor(F.col("at") / F.col("nc"))).alias("i"), (F.col("bj").cast("bigint") * size + F.col("at") % F.col("nc")).alias("j"), "v")
    return out.filter("v <> 0") if drop_zeros else out


def transpose_blocks(blocks: DataFrame) -> DataFrame:
    if "at" in blocks.columns:
        turned = F.transform("at", lambda x: (x % F.col("nc") * F.col("nr") + F.floor(x / F.col("nc"))).cast("int"))
        return blocks.withColumn("at", turned).select(F.col("bj").alias("bi"), F.col("bi").alias("bj"), F.col("nc").alias("nr"), F.col("nr").alias("nc"), "at", "data")

    def each(batches: Iterable[pd.DataFrame]):
        for b in batches:
            yield pd.DataFrame([(r.bj, r.bi, r.nc, r.nr, np.asarray(r.data).reshape(r.nr, r.nc).T.ravel()) for r in b.itertuples()], columns=["bi", "bj", "nr", "nc", "data"])

    return blocks.mapInPandas(each, BLOCK)


def validate(a: DataFrame, b: DataFrame, task_mb: int = 1024, inner: tuple[int, int] | None = None) -> tuple[int, int, int, int]:
    """Block rows, inner blocks, block columns, and cells of the largest block; an error for a block twice, different inner sizes, or blocks too large for a task.

    Inner sizes are compared by ``inner`` (columns of a, rows of b) where it is named, else by the inner blocks that are there: matrices whose last inner blocks are empty and absent need ``inner``.
    """
    for side in (a, b):
        if side.groupBy("bi", "bj").count().filter("count > 1").limit(1).count():
            raise ValueError("a block twice")
    top = lambda x: x.agg(F.max("bi").alias("bi"), F.max("bj").alias("bj"), F.max(F.col("nr") * F.col("nc")).alias("cells")).first()
    x, y = top(a), top(b)
    if inner is not None and inner[0] != inner[1]:
        raise ValueError(f"inner dimensions {inner[0]} and {inner[1]}")
    if inner is None and None not in (x["bj"], y["bi"]) and x["bj"] != y["bi"]:
        raise ValueError(f"{x['bj'] + 1} inner blocks on the left, {y['bi'] + 1} on the right; name the inner sizes if the last ones are empty")
    if a.select(F.col("bj").alias("k"), "nc").distinct().join(b.select(F.col("bi").alias("k"), F.col("nr")).distinct(), "k").filter("nc <> nr").limit(1).count():
        raise ValueError("inner block sizes differ")
    cells = max(x["cells"] or 0, y["cells"] or 0)
    if 8 * 3 * cells > task_mb << 20:
        raise ValueError("two blocks and their product don't fit a task")
    return (x["bi"] or 0) + 1, max(x["bj"] or 0, y["bi"] or 0) + 1, (y["bj"] or 0) + 1, cells


def _summed(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
    total = None
    for data in part["data"]:
        total = np.array(data, np.float64) if total is None else np.add(total, data, out=total)
    return pd.DataFrame([(key[0], key[1], key[-1], part["nr"].iloc[0], part["nc"].iloc[0], total)], columns=["bi", "bj", "s", "nr", "nc", "data"])


def _folded(parts: DataFrame, slots: int) -> DataFrame:
    """Sums of partial products (``bi, bj, s, nr, nc, data``; ``s`` one of ``slots``) in two levels, so that no task adds up all of a cell's."""
    schema = "bi int, bj int, s int, nr int, nc int, data array<double>"
    if slots > 1:
        parts = parts.groupBy("bi", "bj", "s").applyInPandas(_summed, schema)
    return parts.withColumn("s", F.lit(0)).groupBy("bi", "bj", "s").applyInPandas(_summed, schema).drop("s")


PART = "bi int, bj int, s int, nr int, nc int, data array<double>"


def _by_inner(left: DataFrame, right: DataFrame, inner_blocks: int, kernel: str = "level3") -> DataFrame:
    """Blocks of the product of ``k, b, nr, nc, data`` on either side.

    Each block moves once. A task takes ranges of successive inner blocks, so that what it adds up comes from one region where ids that stand together occur together; per inner block it holds
    the right blocks and streams the left ones. Sums of ranges are added in two levels.
    """
    ranges = max(1, min(inner_blocks, 2 * int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    slots = math.isqrt(ranges) if ranges > FOLD else 1
    side = lambda x, n: x.select(F.floor(F.col("k") * ranges / inner_blocks).cast("int").alias("range"), "k", F.lit(n).alias("side"), "b", "nr", "nc", "data")
    both = side(left, 1).unionByName(side(right, 0)).repartition("range").sortWithinPartitions("k", "side")

    def product(batches: Iterable[pa.RecordBatch]):
        held: dict[tuple[int, int, int], np.ndarray] = {}
        size, now, rights, wide = 0, None, [], None

        def flush():
            items, n = list(held.items()), 0
            while n < len(items):
                some, cells = [], 0
                while n < len(items) and (not some or cells + items[n][1].size <= SENT_CELLS):
                    some, cells, n = [*some, items[n]], cells + items[n][1].size, n + 1
                numbers = [[at[0] for at, _ in some], [at[1] for at, _ in some], [at[2] for at, _ in some], [m.shape[0] for _, m in some], [m.shape[1] for _, m in some]]
                yield _blocks(["bi", "bj", "s", "nr", "nc"], numbers, np.r_[0, np.cumsum([m.size for _, m in some])], np.concatenate([m.ravel() for _, m in some]))

        for t in batches:
            rng, k, left_side, b, nr, nc = (t.column(c).to_numpy(zero_copy_only=False) for c in range(6))
            data = t.column(6)
            cuts, values = data.offsets.to_numpy(), data.values.to_numpy(zero_copy_only=False)
            for n in range(t.num_rows):
                if k[n] != now:
                    now, rights, wide = k[n], [], None
                m = values[cuts[n] : cuts[n + 1]]
                if not left_side[n]:
                    rights.append((int(b[n]), m.copy().reshape(nr[n], nc[n])))
                    continue
                if not rights:
                    continue
                if wide is None:
                    wide = np.concatenate([y for _, y in rights], 1)
                out, col = gemm(m.reshape(nr[n], nc[n]), wide, kernel), 0
                for bj, y in rights:
                    key, got = (int(b[n]), bj, int(rng[n]) % slots), out[:, col : col + y.shape[1]]
                    col += y.shape[1]
                    if key in held:
                        held[key] += got
                    else:
                        held[key], size = got.copy(), size + got.size
                if size > HELD_CELLS:
                    yield from flush()
                    held, size = {}, 0
        yield from flush()

    return _folded(both.mapInArrow(product, PART), slots)


def block_multiply(a: DataFrame, b: DataFrame, strategy: str = "grid", kernel: str = "level3", task_mb: int = 1024, inner: tuple[int, int] | None = None, shape: tuple[int, int, int, int] | None = None, filled: int | None = None) -> DataFrame:
    """Blocks of the product, sparse where those of either side are and are joined. ``shape``: what ``validate`` would find, for blocks just made from entries of known sizes; ``filled``: cells of a side at most, for sparse ones. ``replicate``: copies of blocks meet at (bi, bj, k); ``pruned``: only copies with a partner; ``join``: each block is sent once, by the inner index. Of these,
    partial products are added up in the task that made them, then in two levels. ``grid``: the copies for a result block and a range of k meet in one task, which sums them; a range is as
    long as fits ``task_mb``, and only sums of ranges move again."""
    p, r, q, cells = shape or validate(a, b, task_mb, inner)
    if strategy == "join" and "at" in a.columns and "at" in b.columns:
        return _by_inner_cells(a, b, p, r, q, cells, filled)
    a, b = dense_blocks(a), dense_blocks(b)
    if strategy == "join":
        return _by_inner(a.select(F.col("bj").alias("k"), F.col("bi").alias("b"), "nr", "nc", "data"), b.select(F.col("bi").alias("k"), F.col("bj").alias("b"), "nr", "nc", "data"), r, kernel)
    left, right = a.select(F.col("bi"), F.col("bj").alias("k"), F.col("nr"), F.col("nc").alias("inner"), F.col("data").alias("x")), b.select(F.col("bi").alias("k"), F.col("bj"), F.col("nc").alias("cols"), F.col("data").alias("y"))
    slots = math.isqrt(r) if r > FOLD else 1
    part = "bi int, bj int, s int, nr int, nc int, data array<double>"

    def product(batches: Iterable[pd.DataFrame]):
        held: dict[tuple[int, int, int], np.ndarray] = {}
        size = 0

        def flush() -> pd.DataFrame:
            return pd.DataFrame([(*at, *m.shape, m.ravel()) for at, m in held.items()], columns=["bi", "bj", "s", "nr", "nc", "data"])

        for t in batches:
            for row in t.itertuples():
                m, at = gemm(np.asarray(row.x).reshape(row.nr, row.inner), np.asarray(row.y).reshape(row.inner, row.cols), kernel), (row.bi, row.bj, row.k % slots)
                if at in held:
                    held[at] += m
                else:
                    held[at], size = m, size + m.size
                if size > HELD_CELLS:
                    yield flush()
                    held, size = {}, 0
        if held:
            yield flush()

    if strategy == "pruned":
        there = right.select("k", "bj").distinct()
        left = left.join(there, "k")
        right = right.join(a.select(F.col("bi"), F.col("bj").alias("k")).distinct(), "k")
    else:
        left = left.withColumn("bj", F.explode(F.sequence(F.lit(0), F.lit(q - 1))))
        right = right.withColumn("bi", F.explode(F.sequence(F.lit(0), F.lit(p - 1))))
    if strategy in ("replicate", "pruned"):
        return _folded(left.join(right, ["bi", "bj", "k"]).mapInPandas(product, part), slots)
    length = max(1, (task_mb << 20) // (8 * 4 * max(1, cells)))  # blocks of both sides, held twice: as rows and as arrays
    ranges = -(-r // length)
    slots = math.isqrt(ranges) if ranges > FOLD else 1

    def cell(key, xs: pd.DataFrame, ys: pd.DataFrame) -> pd.DataFrame:
        other, total = {y.k: y for y in ys.itertuples()}, None
        for x in xs.sort_values("k").itertuples():
            if x.k in other:
                y = other[x.k]
                m = gemm(np.asarray(x.x).reshape(x.nr, x.inner), np.asarray(y.y).reshape(x.inner, y.cols), kernel)
                total = m if total is None else total + m
        return pd.DataFrame([] if total is None else [(key[0], key[1], key[2] % slots, *total.shape, total.ravel())], columns=["bi", "bj", "s", "nr", "nc", "data"])

    at = F.floor(F.col("k") / length).cast("int")
    sums = left.withColumn("range", at).groupBy("bi", "bj", "range").cogroup(right.withColumn("range", at).groupBy("bi", "bj", "range")).applyInPandas(cell, part)
    return _folded(sums, slots) if ranges > 1 else sums.drop("s")


#: Rows of one side that a task of ``similar_pairs`` holds, and cells of products at once.
PAIR_ROWS, PAIR_CELLS = 100_000, 1 << 22


def similar_pairs(rows: DataFrame, above: float) -> DataFrame:
    """``i, j, v`` (i < j) where the inner product of ``i, row`` exceeds ``above``, by products of blocks. Rows are dealt into groups and a task takes two groups, so a row is copied once a
    group and not once a block; only cells above leave a task. Groups are as many as keep all cores busy, or as memory asks for."""
    n, sc = rows.count(), rows.sparkSession.sparkContext
    groups = max(-(-n // PAIR_ROWS), next(g for g in range(1, 10**6) if g * (g + 1) >= 4 * sc.defaultParallelism))
    g = F.pmod(F.xxhash64("i"), F.lit(groups)).cast("int")
    pair = lambda k: F.least(g, k) * groups + F.greatest(g, k)
    dealt = rows.select("i", "row", g.alias("g"), F.explode(F.transform(F.sequence(F.lit(0), F.lit(groups - 1)), pair)).alias("pair"))

    def product(key, table):
        first, second = divmod(key[0].as_py(), groups)
        ids, of = table.column("i").to_numpy(), table.column("g").to_numpy()
        data = table.column("row").combine_chunks()
        m = data.flatten().to_numpy().reshape(len(ids), -1).astype(np.float64)
        x, y = np.flatnonzero(of == first), np.flatnonzero(of == second)
        right, found, step = m[y].T, [], max(1, PAIR_CELLS // max(1, len(y)))
        for at in range(0, len(x), step):
            some = x[at : at + step]
            cells = m[some] @ right
            a, b = np.nonzero(cells > above)
            p, q = ids[some[a]], ids[y[b]]
            keep = p < q if first == second else p != q
            found.append((np.minimum(p, q)[keep], np.maximum(p, q)[keep], cells[a, b][keep]))
        i, j, v = (np.concatenate([f[c] for f in found]) if found else np.zeros(0) for c in range(3))
        return pa.table({"i": pa.array(i, pa.int64()), "j": pa.array(j, pa.int64()), "v": pa.array(v, pa.float64())})

    return dealt.groupBy("pair").applyInArrow(product, "i bigint, j bigint, v double")


def block_copies(a: DataFrame, b: DataFrame) -> int:
    """Blocks that the replicated strategy sends."""
    p, _, q, _ = validate(a, b)
    return a.count() * q + b.count() * p


def multiply_by_blocks(a: DataFrame, b: DataFrame, size: int = 1024, sparse: bool | None = None) -> DataFrame:
    """The product of entries by way of blocks: fewer rows move where blocks are well filled. ``sparse`` keeps the right blocks sparse (None: if less than ``DENSE_FROM`` of b's cells are filled)."""
    rows, inner, cols, filled, left = _dims(a, b)
    if sparse is None:
        sparse = filled < DENSE_FROM * inner * cols
    if sparse:
        return multiply_sparse_blocks(a, b, size, inner, max(filled, left), min(rows, cols))
    shape = (-(-rows // size), max(1, -(-inner // size)), -(-cols // size), size * size)
    return blocks_to_entries(block_multiply(entries_to_blocks(a, rows, inner, size), entries_to_blocks(b, inner, cols, size), "join", shape=shape), size)


def entries_to_rows(a: DataFrame, n_cols: int) -> DataFrame:
    """``i, row``: dense rows of entries; rows without an entry are absent."""

    def build(key, part: pd.DataFrame) -> pd.DataFrame:
        row = np.zeros(n_cols)
        np.add.at(row, part["j"].to_numpy(), part["v"].to_numpy())
        return pd.DataFrame({"i": [int(key[0])], "row": [row]})

    return a.groupBy("i").applyInPandas(build, "i bigint, row array<double>")


def to_local(a: DataFrame, n_rows: int, n_cols: int) -> np.ndarray:
    """The whole matrix of entries on the driver; more than ``MAX_LOCAL`` cells are refused. Entries of one cell are summed."""
    if n_rows * n_cols > MAX_LOCAL:
        raise ValueError("the matrix is too large for the driver")
    out = np.zeros((n_rows, n_cols))
    for r in a.groupBy("i", "j").agg(F.sum("v").alias("v")).toLocalIterator():
        out[r["i"], r["j"]] = r["v"]
    return out


def _dims(a: DataFrame, b: DataFrame) -> tuple[int, int, int, int, int]:
    """Rows, inner size, columns, and entries of b and of a: one scan of either, in one job."""
    side = lambda x, n: x.agg(F.lit(n).alias("side"), F.coalesce(F.max("i"), F.lit(-1)).alias("i"), F.coalesce(F.max("j"), F.lit(-1)).alias("j"), F.count("*").alias("n"))
    x, y = side(a, 0).unionByName(side(b, 1)).orderBy("side").collect()
    return x["i"] + 1, max(x["j"], y["i"]) + 1, y["j"] + 1, y["n"], x["n"]


#: Columns of a packet of entries: where it goes, its side (0 right, 1 left, 2 sums), and inner index, outer index and value of each entry.
PACKET = "at int, side int, k binary, o binary, v binary"


def _packed(x: np.ndarray) -> bytes:
    """Numbers in as few bytes as hold them, the bytes of a place together, compressed; whole numbers of any kind as distances from the smallest."""
    if x.dtype.kind == "f":
        with np.errstate(invalid="ignore"):
            whole = x.astype(np.int64)
        whole = whole if len(x) and (whole == x).all() and np.abs(whole).max() < 1 << 53 else None
    else:
        whole = x.astype(np.int64, copy=False)
    low, kind = 0, "f8"
    if whole is not None:
        low = int(whole.min()) if len(x) else 0
        far = whole.astype(np.uint64) - np.uint64(low % (1 << 64))
        kind = next(f"u{n}" for n in (1, 2, 4, 8) if n == 8 or not len(x) or far.max() < 1 << 8 * n)
        x = far.astype(kind)
    data = np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T).tobytes()
    return kind.encode() + struct.pack("<qq", low, len(x)) + pa.compress(data, "zstd", asbytes=True)


def _unpacked(data: bytes) -> np.ndarray:
    """Numbers as they were, whole ones in four bytes where those hold them."""
    kind, (low, n) = data[:2].decode(), struct.unpack("<qq", data[2:18])
    width = int(kind[1])
    x = np.frombuffer(pa.decompress(data[18:], n * width, "zstd", asbytes=True), np.uint8).reshape(width, n)
    x = np.ascontiguousarray(x.T).reshape(-1).view(kind)
    if kind == "f8":
        return x
    if kind != "u8" and -(1 << 31) <= low and low + (int(x.max()) if n else 0) < 1 << 31:
        return (x.astype(np.int64) + low).astype(np.int32)
    return (x.astype(np.uint64) + np.uint64(low % (1 << 64))).astype(np.int64)


def _packets(at: np.ndarray, side: int, k: np.ndarray, o: np.ndarray, v: np.ndarray):
    """A batch of packets, one for each place and ``SENT_CELLS`` entries."""
    if not len(at):
        return
    order = np.argsort(at, kind="stable")
    at, k, o, v = at[order], k[order], o[order], v[order]
    starts = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
    rows = [(int(at[first]), slice(n, min(n + SENT_CELLS, stop))) for first, stop in zip(starts, [*starts[1:], len(at)], strict=True) for n in range(first, stop, SENT_CELLS)]
    for some in (rows[n : n + 64] for n in range(0, len(rows), 64)):
        yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in some], pa.int32()), pa.array([side] * len(some), pa.int32()), *(pa.array([_packed(x[part]) for _, part in some], pa.binary()) for x in (k, o, v))], ["at", "side", "k", "o", "v"])


def _unpack(batch: pa.RecordBatch, into: dict[int, dict[int, list]]) -> None:
    """Adds a batch's packets to what came before, by place and side."""
    for at, side, *entry in zip(*(batch.column(c).to_pylist() for c in range(5)), strict=True):
        into.setdefault(at, {}).setdefault(side, []).append([*map(_unpacked, entry[:2]), _unpacked(entry[2]).astype(np.float64, copy=False)])


def _joined(parts: list | None) -> list[np.ndarray]:
    """The parts' entries, one after the other; the parts are given up."""
    out = []
    for n, kind in enumerate((np.int64, np.int64, np.float64)):
        out.append(np.concatenate([x[n] for x in parts]) if parts else np.zeros(0, kind))
        for x in parts or []:
            x[n] = None
    return out


def _cells(left: list[np.ndarray], right: list[np.ndarray]):
    """``i, j, v`` of the product of entries ``k, o, v``, in order of rows and columns, each row whole; cells that are 0 are left out. Only pairs that meet are made, ``HELD_CELLS`` / 16 at a time."""
    (k, i, x), (kr, j, y) = left, right
    order = np.argsort(kr, kind="stable")
    ks, starts, counts = np.unique(kr[order], return_index=True, return_counts=True)
    js, col = np.unique(j[order], return_inverse=True)
    y, wide, most = y[order], len(js), max(1, HELD_CELLS // 16)
    if not wide:
        return
    place = np.minimum(np.searchsorted(ks, k), len(ks) - 1)
    meets = np.flatnonzero(ks[place] == k)
    meets = meets[np.argsort(i[meets], kind="stable")]
    i, x, place = i[meets], x[meets], place[meets]
    first, pairs = starts[place], counts[place]
    del k, kr, j, order, meets, place
    ends = np.cumsum(pairs)
    rows = np.flatnonzero(np.r_[True, i[1:] != i[:-1]]) if len(i) else np.zeros(0, np.int64)
    bounds, before = np.r_[rows, len(i)], np.r_[0, ends]

    def made(a: int, b: int, row: np.ndarray):
        """Cells and values of the pairs of left entries a to b."""
        n = pairs[a:b]
        of = np.repeat(np.arange(b - a), n)
        at = np.arange(before[b] - before[a]) + np.repeat(first[a:b] - (before[a:b] - before[a]), n)
        return (row * wide)[of] + col[at], x[a:b][of] * y[at]

    r = 0
    while r < len(rows):
        stop = max(r + 1, int(np.searchsorted(before[bounds], before[bounds[r]] + most, "right")) - 1)
        a, b = bounds[r], bounds[stop]
        if stop == r + 1:  # a row of any length, in parts
            total = np.zeros(wide)
            while a < b:
                z = min(b, max(a + 1, int(np.searchsorted(before, before[a] + most, "right")) - 1))
                cell, v = made(a, z, np.zeros(z - a, np.int64))
                total += np.bincount(cell, v, wide)
                a = z
            cell = np.flatnonzero(total)
            v = total[cell]
        else:
            cell, v = made(a, b, np.repeat(np.arange(stop - r), np.diff(bounds[r : stop + 1])))
            if (stop - r) * wide <= 8 * len(cell):
                total = np.bincount(cell, v, (stop - r) * wide)
                cell = np.flatnonzero(total)
                v = total[cell]
            else:
                cell, where = np.unique(cell, return_inverse=True)
                v = np.bincount(where, v, len(cell))
                cell, v = cell[v != 0], v[v != 0]
        yield i[rows[r:stop]][cell // wide], js[cell % wide], v
        r = stop


def _dealt_product(packets: DataFrame, size: int, tasks: int, grid: tuple[int, int], out, schema: str, pairs=None, sums: DataFrame | None = None) -> DataFrame:
    """The product of entries that come in packets by inner index (``tasks`` places). Rows and columns are dealt by ``size`` successive ones into ``grid`` parts.

    A task that has all entries of its inner indices sends each left one to those parts of columns, and each right one to those parts of rows, in which it has a partner; or, where there are
    fewer, it makes the products and sends sums. The task of a part of rows and of columns then has all that its cells are sums of. ``out``: what a task makes of its cells.
    ``pairs``: left and right entries of those of both sides of a place (None: the sides). ``sums``: entries that are added to the product."""
    p, q = grid

    def part(o: np.ndarray, n: int, by: int) -> np.ndarray:
        """Successive ones go to parts in a mixed order, another one for rows than for columns."""
        x = (o // size).astype(np.uint64) * np.uint64(by)
        return ((x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(33)).astype(np.int64) % n

    def deal(batches: Iterable[pa.RecordBatch]):
        came: dict[int, dict[int, list]] = {}
        for batch in batches:
            _unpack(batch, came)
        while came:  # one place after the other
            sides = came.pop(next(iter(came)))
            (k, i, x), (kr, j, y) = (pairs or (lambda *of: of))(_joined(sides.get(1)), _joined(sides.get(0)))
            del sides
            both = np.intersect1d(k, kr)
            pick, pick_r = np.isin(k, both), np.isin(kr, both)
            (k, i, x), (kr, j, y) = (k[pick], i[pick], x[pick]), (kr[pick_r], j[pick_r], y[pick_r])
            r, c, z, zr = part(i, p, 0x9E3779B97F4A7C15), part(j, q, 0xC2B2AE3D27D4EB4F), np.searchsorted(both, k), np.searchsorted(both, kr)
            rows_of, cols_of = np.zeros((len(both), p), bool), np.zeros((len(both), q), bool)
            rows_of[z, r] = cols_of[zr, c] = True
            sent = int(cols_of.sum(1)[z].sum() + rows_of.sum(1)[zr].sum())
            if len(np.unique(i)) * len(np.unique(j)) <= sent:
                for a, b, v in _cells([k, i, x], [kr, j, y]):
                    yield from _packets(part(a, p, 0x9E3779B97F4A7C15) * q + part(b, q, 0xC2B2AE3D27D4EB4F), 2, b, a, v)
                continue
            at, to = np.nonzero(cols_of[z])
            yield from _packets(r[at] * q + to, 1, k[at], i[at], x[at])
            at, to = np.nonzero(rows_of[zr])
            yield from _packets(to * q + c[at], 0, kr[at], j[at], y[at])

    def total(batches: Iterable[pa.RecordBatch]):
        now: dict[int, dict[int, list]] = {}

        def cells(sides: dict[int, list]):
            if 2 not in sides:
                return _cells(_joined(sides.get(1)), _joined(sides.get(0)))
            b, a, v = _joined(sides[2])
            more = [x for x in _cells(_joined(sides.get(1)), _joined(sides.get(0)))]
            a, b, v = (np.concatenate([x, *(m[n] for m in more)]) for n, x in enumerate((a, b, v)))
            ids, cols = np.unique(a, return_inverse=True), np.unique(b, return_inverse=True)
            cell, where = np.unique(ids[1] * len(cols[0]) + cols[1], return_inverse=True)
            v = np.bincount(where, v, len(cell))
            cell, v = cell[v != 0], v[v != 0]
            return iter([(ids[0][cell // len(cols[0])], cols[0][cell % len(cols[0])], v)])

        for batch in batches:
            for n in range(batch.num_rows):
                if now and batch.column(0)[n].as_py() not in now:
                    yield from out(cells(now.popitem()[1]))
                _unpack(batch.slice(n, 1), now)
        if now:
            yield from out(cells(now.popitem()[1]))

    def old(batches: Iterable[pa.RecordBatch]):
        held, n = [], 0
        for last, batch in chain(((False, b) for b in batches), [(True, None)]):
            if not last:
                held.append([batch.column(c).to_numpy() for c in range(3)])
                n += batch.num_rows
            if held and (last or n > SENT_CELLS):
                a, b, v = (np.concatenate(x) for x in zip(*held, strict=True))
                held, n = [], 0
                yield from _packets(part(a, p, 0x9E3779B97F4A7C15) * q + part(b, q, 0xC2B2AE3D27D4EB4F), 2, b, a, v)

    dealt = packets.repartitionById(tasks, "at").mapInArrow(deal, PACKET)
    if sums is not None:
        dealt = dealt.unionByName(sums.select("i", "j", "v").mapInArrow(old, PACKET))
    return dealt.repartitionById(p * q, "at").sortWithinPartitions("at").mapInArrow(total, schema)


def _entries_out(cells: Iterable[tuple[np.ndarray, np.ndarray, np.ndarray]]):
    for i, j, v in cells:
        for n in range(0, len(v), SENT_CELLS):
            yield pa.RecordBatch.from_arrays([pa.array(x[n : n + SENT_CELLS], t) for x, t in ((i, pa.int64()), (j, pa.int64()), (v, pa.float64()))], ["i", "j", "v"])


def _grid(spark: SparkSession, filled: int, blocks: int, outer: int) -> tuple[int, tuple[int, int], int]:
    """Tasks by inner index, parts of rows and of columns, and how many successive blocks stay together, for so many entries a side, inner blocks, and blocks of rows or columns."""
    least = next(g for g in range(1, 10**6) if g * g >= 2 * spark.sparkContext.defaultParallelism)
    parts = max(-(-filled // TASK_ENTRIES), min(least, -(-filled // 50_000)), 1)
    return min(blocks, max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-filled // 1_000_000))), (parts, parts), max(1, min(8, outer // (4 * parts)))


def _sided(x: DataFrame, outer: str, inner: str, n: int) -> DataFrame:
    """``side, k, o, v`` of entries that have both indices and a value."""
    return x.filter("i IS NOT NULL AND j IS NOT NULL AND v IS NOT NULL").select(F.lit(n).alias("side"), F.col(inner).cast("bigint").alias("k"), F.col(outer).cast("bigint").alias("o"), F.col("v").cast("double").alias("v"))


def inner_packets(sided: DataFrame, size: int, tasks: int) -> DataFrame:
    """Packets of ``side, k, o, v``, by inner block."""

    def pack(batches: Iterable[pa.RecordBatch]):
        held, n = {0: [], 1: []}, 0

        def flush():
            for s, some in held.items():
                if some:
                    k, o, v = _joined(some)
                    some.clear()
                    yield from _packets(k // size % tasks, s, k, o, v)

        for batch in batches:
            s, *entry = (batch.column(c).to_numpy(zero_copy_only=False) for c in range(4))
            for which in (0, 1):
                if (pick := s == which).any():
                    held[which].append([x[pick] for x in entry])
            n += len(s)
            if n > SENT_CELLS:
                yield from flush()
                n = 0
        yield from flush()

    return sided.mapInArrow(pack, PACKET)


def multiply_sparse_blocks(a: DataFrame, b: DataFrame, size: int = 1024, inner: int | None = None, filled: int | None = None, outer: int | None = None) -> DataFrame:
    """The product by blocks of which only the filled cells move, many in a packet: once by inner block, then to the tasks of those parts of the product in which they have a partner. A task adds up
    its cells whole, so no products move, and no cell that is empty is held. ``inner``: the inner size, and ``filled``: entries of a side at most, and ``outer``: rows or columns, where they are known. Entries without an index or a value are none."""
    if None in (inner, filled, outer):
        rows, found, cols, n_b, n_a = _dims(a, b)
        inner, filled, outer = found if inner is None else inner, max(n_a, n_b), min(rows, cols)
    tasks, grid, run = _grid(a.sparkSession, filled, max(1, -(-inner // size)), outer // size)
    packets = inner_packets(_sided(a, "i", "j", 1).unionByName(_sided(b, "j", "i", 0)), size, tasks)
    return _dealt_product(packets, size * run, tasks, grid, _entries_out, "i bigint, j bigint, v double")


def _by_inner_cells(a: DataFrame, b: DataFrame, p: int, r: int, q: int, cells: int, filled: int | None) -> DataFrame:
    """Sparse blocks of the product of sparse blocks, of ``cells`` places at most: the filled cells of each block are sent once, by its inner block, and go on as in ``multiply_sparse_blocks``.

    An outer index is ((block) * cells + rows of the block - 1) * cells + row, so that a block's size travels with its cells."""
    if filled is None:
        filled = max(x.agg(F.coalesce(F.sum(F.size("at")), F.lit(0))).first()[0] for x in (a, b))
    tasks, grid, run = _grid(a.sparkSession, filled, r, min(p, q))
    side = lambda x, n: x.select("bi", "bj", "nr", "nc", "at", "data", F.lit(n).alias("side"))

    def pack(batches: Iterable[pa.RecordBatch]):
        held, n = {0: [], 1: []}, 0

        def flush():
            for s, some in held.items():
                if some:
                    k, o, v = _joined(some)
                    some.clear()
                    yield from _packets(k // cells % tasks, s, k, o, v)

        for batch in batches:
            (bi, bj, nr, nc), of, at, v = _block_cells(batch)
            s = batch.column(6).to_numpy()[of]
            row, col = at // nc[of], at % nc[of]
            for which in (0, 1):
                pick = s == which
                x, m = of[pick], v[pick]
                outer, tall, k, o = (bi, nr, bj[x] * cells + col[pick], row[pick]) if which else (bj, nc, bi[x] * cells + row[pick], col[pick])
                held[which].append([k, (outer[x] * cells + tall[x] - 1) * cells + o, m])
            n += len(s)
            if n > SENT_CELLS:
                yield from flush()
                n = 0
        yield from flush()

    def blocks(found: Iterable[tuple[np.ndarray, np.ndarray, np.ndarray]]):
        """Sparse blocks of cells that come in order of rows: a row of blocks is whole when another one begins."""

        def made(parts: list):
            i, j, v = (np.concatenate(x) for x in zip(*parts, strict=True))
            place = lambda x: (x // cells // cells, x // cells % cells + 1, x % cells)
            (x, nr, row), (y, nc, col) = place(i), place(j)
            order = np.lexsort((y, x))
            x, y, nr, nc, row, col, v = (m[order] for m in (x, y, nr, nc, row, col, v))
            starts = np.flatnonzero(np.r_[True, (x[1:] != x[:-1]) | (y[1:] != y[:-1])])
            yield _sparse_blocks([m[starts] for m in (x, y, nr, nc)], np.r_[starts, len(x)], row * nc + col, v)

        rest: list = []
        for i, j, v in found:
            block = i // cells // cells
            if not len(i):
                continue
            if rest and rest[-1][0][-1] // cells // cells != block[0]:
                yield from made(rest)
                rest = []
            whole = int(np.searchsorted(block, block[-1]))
            if whole:
                yield from made([*rest, (i[:whole], j[:whole], v[:whole])])
                rest = []
            rest.append((i[whole:], j[whole:], v[whole:]))
        if rest:
            yield from made(rest)

    return _dealt_product(side(a, 1).unionByName(side(b, 0)).mapInArrow(pack, PACKET), cells * cells * run, tasks, grid, blocks, SPARSE_BLOCK)


def _pairs_with_new(new: list[np.ndarray], old: list[np.ndarray]) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Left and right entries of all pairs that a new entry takes part in: new with any, old with new; the inner index says which."""
    (k, o, v), (kr, j, y) = new, old
    k, kr = k.astype(np.int64) * 2, kr.astype(np.int64) * 2
    return [np.concatenate(x) for x in ((k, kr + 1), (o, j), (v, y))], [np.concatenate(x) for x in ((k, kr, k + 1), (o, j, o), (v, y, v))]


def packets_to_entries(packets: DataFrame, tasks: int) -> DataFrame:
    """One entry a cell of packets by inner index; cells that are 0 are left out."""

    def total(batches: Iterable[pa.RecordBatch]):
        came: dict[int, dict[int, list]] = {}
        for batch in batches:
            _unpack(batch, came)
        while came:
            k, o, v = _joined([x for some in came.pop(next(iter(came))).values() for x in some])
            ks, outer = np.unique(k, return_inverse=True), np.unique(o, return_inverse=True)
            cell, where = np.unique(ks[1] * len(outer[0]) + outer[1], return_inverse=True)
            v = np.bincount(where, v, len(cell))
            cell, v = cell[v != 0], v[v != 0]
            yield from _entries_out([(outer[0][cell % len(outer[0])], ks[0][cell // len(outer[0])], v)])

    return packets.repartitionById(tasks, "at").mapInArrow(total, "i bigint, j bigint, v double")


def grow_gram(old: tuple[DataFrame, DataFrame] | None, delta: DataFrame, keep, size: int = 128) -> tuple[DataFrame, DataFrame]:
    """A and the product of A with its transpose after ``delta`` is added to A; only products that new entries take part in are made, and none of them moves. ``keep`` is done to the new entries' packets, which are used twice."""
    top = delta.agg(F.count("*").alias("n"), F.coalesce(F.max("i"), F.lit(0)).alias("i")).first()
    filled = top["n"] + (old[0].count() if old else 0)
    tasks, grid, run = _grid(delta.sparkSession, filled, 1 << 30, max(0, top["i"]) // size)
    least = math.isqrt(old[1].count() // TASK_ENTRIES) if old else 0  # cells of the product that a task takes are bounded, too
    grid = tuple(max(n, least + 1) for n in grid)
    new = keep(inner_packets(_sided(delta, "i", "j", 1), size, tasks))
    both = new.unionByName(inner_packets(_sided(old[0], "i", "j", 0), size, tasks)) if old else new
    return packets_to_entries(both, tasks), _dealt_product(both, size * run, tasks, grid, _entries_out, "i bigint, j bigint, v double", _pairs_with_new, old and old[1])
