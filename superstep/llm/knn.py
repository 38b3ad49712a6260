"""Exact top-k inner products by a Voronoi join.

Candidates are lifted onto a sphere: x gets one more coordinate, so that all have the length of the longest; a query, scaled to that length, then
has its greatest products with the rows at the smallest angles. Queries and candidates go to the cells of pivots, whose number grows like the root of the rows.
From each cell's summary (its k + 1 rows nearest to the pivot) comes an upper bound on the angle of each query's k-th
row; from it, by the triangle inequality and by the plane between the query's own pivot and the cell's, the shell of each cell that can matter to the
query. Queries of neighbouring cells form a group, whose shells are the unions of theirs. Only rows in such shells are sent to a group, in blocks;
blocks are solved locally in whole numbers and their best are merged.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from superstep.llm.common import map_batches
from superstep.plans.lineage import cut

#: Queries of a group and rows of a block, about; rows that go to one block together, at most.
GROUP, BLOCK, TOGETHER = 512, 8192, 1024
#: Pivots and groups at most: what each executor knows of the shells is a table of one by the other. Beyond, cells and groups grow and have more blocks.
MOST_PIVOTS, MOST_GROUPS = 2048, 2048
#: A row beyond so many times the greatest squared length of the pivots is in no cell but sent to every group.
OUTLIER = 1.25
#: Angles are computed to better than this.
SLACK = 1e-6
#: Whole numbers of a vector that lie within a long are packed as such; others as text.
_LONG = 1 << 62
#: A cell for rows that are in none.
NOWHERE = -1


def scaled(vectors: pa.Array, scale: int) -> tuple[np.ndarray, list[bytes], list[np.ndarray]]:
    """Places of usable vectors; floor(scale * x) of each, packed; and the same in doubles, brought to a length that has a square."""
    places, packed, near = [], [], []
    for k, v in enumerate(vectors):
        if not v.is_valid or v.values.null_count:
            continue
        x = v.values.to_numpy(zero_copy_only=False).astype(np.float64) if len(v.values) else np.zeros(0)
        if not np.isfinite(x).all():
            continue
        with np.errstate(over="ignore"):
            whole = np.floor(scale * x)
        places.append(k)
        if (np.abs(whole) < _LONG).all():
            packed.append(b"n" + whole.astype(np.int64).tobytes() if (np.abs(whole) >= 1 << 31).any() else b"i" + whole.astype(np.int32).tobytes())
        else:  # a double from 2**53 on is a whole number
            packed.append(b"t" + " ".join(str(int(n) if np.isfinite(n) and abs(n) < 2.0**53 else int(y) * scale) for n, y in zip(whole, x, strict=True)).encode())
        near.append(np.where(np.isfinite(whole), whole, np.sign(x) * 1e150).clip(-1e150, 1e150))
    return np.array(places, np.int64), packed, near


def unpacked(packed: bytes) -> np.ndarray:
    """Whole numbers of one vector: int32, int64, or Python's own."""
    kind, rest = packed[:1], packed[1:]
    if kind == b"t":
        return np.array([int(x) for x in rest.split()], object)
    return np.frombuffer(rest, np.int32 if kind == b"i" else np.int64)


def matrix(packed: list[bytes], dim: int) -> np.ndarray:
    """Rows of packed vectors in doubles (products of small ones are exact); missing components are zero."""
    if packed and all(len(p) == 4 * dim + 1 and p[:1] == b"i" for p in packed):
        return np.frombuffer(b"".join(p[1:] for p in packed), np.int32).reshape(len(packed), dim).astype(np.float64)
    out = np.zeros((len(packed), dim))
    for k, p in enumerate(packed):
        x = unpacked(p)
        out[k, : len(x)] = [float(max(min(n, 10**150), -(10**150))) for n in x] if x.dtype == object else x
    return out


def exact(packed: list[bytes], dim: int) -> np.ndarray:
    """Rows of packed vectors in Python's whole numbers."""
    out = np.zeros((len(packed), dim), object)
    for k, p in enumerate(packed):
        x = unpacked(p)
        out[k, : len(x)] = [int(n) for n in x]
    return out


def angles(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Between rows of unit length."""
    return np.arccos(np.clip(a @ b.T, -1.0, 1.0))


@dataclass
class Sphere:
    """Pivots, and how rows and queries are brought onto the unit sphere."""

    centre: np.ndarray
    most: float
    pivots: np.ndarray

    @classmethod
    def of(cls, sample: np.ndarray) -> Sphere:
        centre = sample.mean(0)
        away = sample - centre
        most = max(OUTLIER * float((away**2).sum(1).max()), 1e-300)
        made = cls(centre, most, np.zeros((0, 0)))
        made.pivots, _ = made.rows(sample)
        return made

    def rows(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Lifted rows, and which lie within the sphere at all."""
        away = (x - self.centre) / np.sqrt(self.most)
        rest = 1 - (away**2).sum(1)
        return np.concatenate([away, np.sqrt(np.maximum(rest, 0))[:, None]], 1), rest >= 0

    def queries(self, x: np.ndarray) -> np.ndarray:
        """Directions; a zero query stays zero."""
        big = np.abs(x).max(1, initial=0)[:, None]
        x = x / np.where(big > 0, big, 1)
        size = np.sqrt((x**2).sum(1))[:, None]
        return np.concatenate([x / np.where(size > 0, size, 1), np.zeros((len(x), 1))], 1)


def bounds(sphere: Sphere, ids: np.ndarray, x: np.ndarray, nearest: list[tuple[np.ndarray, np.ndarray]], k: int, looked_at: int = 16) -> tuple[np.ndarray, np.ndarray]:
    """For queries ``ids`` with lifted rows ``x``: angles to all pivots, and an upper bound on the angle of the k-th row of another id (the sphere's half turn if no bound is known)."""
    away = angles(x, sphere.pivots)
    out = np.full(len(x), np.pi)
    order = np.argsort(away, 1, kind="stable")[:, :looked_at]
    for r in range(len(x)):
        if not x[r].any():
            continue
        ends = np.concatenate([away[r, j] + nearest[j][1][nearest[j][0] != ids[r]] for j in order[r]])
        if len(ends) >= k:
            out[r] = min(np.pi, np.partition(ends, k - 1)[k - 1] + SLACK)
    return away, out


def shells(sphere: Sphere, ids: np.ndarray, x: np.ndarray, nearest: list[tuple[np.ndarray, np.ndarray]], k: int) -> tuple[np.ndarray, np.ndarray]:
    """Of each cell the nearest and farthest angle to its pivot at which a row can matter to one of these queries (none: nearest above farthest)."""
    low, high = np.full(len(sphere.pivots), np.inf), np.full(len(sphere.pivots), -np.inf)
    for at in range(0, len(ids), 64):
        some = x[at : at + 64]
        away, most = bounds(sphere, ids[at : at + 64], some, nearest, k)
        own = away.argmin(1)
        # rows of cell j lie on j's side of the plane between pivots j and own: a query whose distance to that plane is beyond its bound needs none of them
        between = np.sqrt(np.maximum(2 - 2 * sphere.pivots[own] @ sphere.pivots.T, 0))
        plane = (np.cos(away[np.arange(len(some)), own])[:, None] - np.cos(away)) / np.maximum(between, 1e-12)
        needed = (plane <= (2 * np.sin(most / 2))[:, None] + SLACK) | (between < 1e-6)
        low = np.minimum(low, np.where(needed, away - most[:, None], np.inf).min(0))
        high = np.maximum(high, np.where(needed, away + most[:, None], -np.inf).max(0))
    return low - SLACK, high + SLACK


def _order_key(score: int) -> bytes:
    """For scores beyond a long: bytes in the order of the scores of one sign."""
    if -(1 << 63) <= score < 1 << 63:
        return b""
    size = (abs(score).bit_length() + 7) // 8
    key = size.to_bytes(8, "big") + abs(score).to_bytes(size, "big")
    return key if score > 0 else bytes(255 - x for x in key) + b"\xff"


def best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the k highest scores, ties to the smaller id; ids ascend."""
    if len(scores) <= k:
        return np.argsort(-scores, kind="stable")
    cut_at = np.partition(scores, len(scores) - k)[len(scores) - k]
    above = np.flatnonzero(scores > cut_at)
    take = np.concatenate([above, np.flatnonzero(scores == cut_at)[: k - len(above)]])
    return take[np.argsort(-scores[take], kind="stable")]


def solve_block(ids: np.ndarray, packed: list[bytes], q_ids: np.ndarray, q_packed: list[bytes], k: int, dim: int) -> list[tuple[int, int, int]]:
    """``query, row, score`` of the k best rows of a block for each query, scores exact.

    Where a bound on lengths says that no product or partial sum goes beyond what a double holds exactly, doubles are multiplied; other rows are
    multiplied in Python's whole numbers.
    """
    order = np.argsort(ids, kind="stable")
    ids, packed = ids[order], [packed[k] for k in order.tolist()]
    x, q = matrix(packed, dim), matrix(q_packed, dim)
    lengths, q_lengths = np.sqrt((x**2).sum(1)), np.sqrt((q**2).sum(1))
    common = np.median(q_lengths) if len(q) else 0.0
    plain_query = q_lengths <= max(16 * common, 1.0)
    plain = lengths * max(16 * common, 1.0) < 2.0**52
    slow, out = np.flatnonzero(~plain), []
    fast_ids, fast = ids[plain], x[plain]
    for at in range(0, len(q), 128):
        scores = (q[at : at + 128] @ fast.T).astype(np.int64) if len(fast) else np.zeros((len(q[at : at + 128]), 0), np.int64)
        for r, line in enumerate(scores, at):
            own = q_ids[r]
            if plain_query[r]:
                a, b = np.searchsorted(fast_ids, own, "left"), np.searchsorted(fast_ids, own, "right")
                line, there = (np.delete(line, slice(a, b)), np.delete(fast_ids, slice(a, b))) if b > a else (line, fast_ids)
                found = [(int(line[t]), int(there[t])) for t in best(there, line, k)]
                rest = slow
            else:
                found, rest = [], np.arange(len(ids))
            if len(rest):
                mine = exact([q_packed[r]], dim)[0]
                for start in range(0, len(rest), 1024):
                    some = rest[start : start + 1024]
                    found += [(int(s), int(ids[t])) for s, t in zip(exact([packed[t] for t in some], dim) @ mine, some, strict=True) if ids[t] != own]
                    found = sorted(found, key=lambda f: (-f[0], f[1]))[:k]
            out += [(int(own), there, s) for s, there in found]
    return out


@dataclass
class Plan:
    """Rows as they are sent to groups and blocks; and what the sending saves."""

    sent: DataFrame
    questions: DataFrame
    rows: int
    groups: int
    pivots: int
    dim: int

    def kept_share(self) -> float:
        """Rows sent to groups, over all rows sent to every group."""
        return (self.sent.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]) / max(1, self.rows * self.groups)


def prepare(vectors: DataFrame, is_query: Column, k: int = 5, scale: int = 256, id_col: str = "vec_id", vector: str = "embedding", pivots: int | None = None, group: int = GROUP, block: int = BLOCK) -> Plan | None:
    """The plan of a search; None without a usable row or query."""
    spark = vectors.sparkSession
    rows = vectors.select(vectors[id_col].cast("bigint").alias("id"), F.coalesce(is_query, F.lit(False)).alias("is_query"), vectors[vector].cast("array<double>").alias("v")).filter("id IS NOT NULL AND v IS NOT NULL")

    def make_packed():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            at, own, near = scaled(batch.column(2), scale)
            take = pa.array(at)
            return pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), pa.array(own, pa.binary()), pa.array([len(x) for x in near], pa.int32())], ["id", "is_query", "v", "dim"])

        return each

    packed = cut(map_batches(rows, make_packed, "id bigint, is_query boolean, v binary, dim int", 4096))
    size = packed.agg(F.count("*").alias("n"), F.max("dim").alias("dim"), F.count(F.when(F.col("is_query"), 1)).alias("asked")).first()
    if not size["n"] or not size["asked"]:
        return None
    dim, pivots = max(1, size["dim"]), min(pivots or max(8, isqrt(size["n"])), MOST_PIVOTS)
    chance = min(1 << 30, 8 * pivots * (1 << 30) // size["n"] + 1)
    plain = packed.filter(F.substring("v", 1, 1) == F.lit(b"i"))
    picked = plain.filter(F.pmod(F.xxhash64("v"), F.lit(1 << 30)) < chance).select("v").distinct().orderBy(F.xxhash64("v"), "v").limit(pivots).collect()
    picked = picked or packed.select("v").orderBy("v").limit(1).collect()
    sphere = Sphere.of(matrix([bytes(r["v"]) for r in picked], dim))
    ball = spark.sparkContext.broadcast(sphere)

    def make_cells():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            x = matrix(batch.column(2).to_pylist(), dim)
            lifted, inside = ball.value.rows(x)
            away = angles(lifted, ball.value.pivots)
            cell = away.argmin(1)
            dist = away[np.arange(len(x)), cell]
            asked = np.flatnonzero(batch.column(1).to_numpy(zero_copy_only=False))
            q_cell = np.zeros(len(x), np.int32)
            q_cell[asked] = angles(ball.value.queries(x[asked]), ball.value.pivots).argmin(1)
            return pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(np.where(inside, cell, NOWHERE), pa.int32()), pa.array(np.where(inside, dist, 0.0)), pa.array(q_cell, pa.int32())], ["id", "is_query", "v", "cell", "dist", "q_cell"])

        return each

    placed = cut(map_batches(packed.drop("dim"), make_cells, "id bigint, is_query boolean, v binary, cell int, dist double, q_cell int", 4096))
    near = F.row_number().over(Window.partitionBy("cell").orderBy("dist", "id"))
    summary: list[list[tuple[int, float]]] = [[] for _ in sphere.pivots]
    for r in placed.filter(F.col("cell") != NOWHERE).select("cell", "dist", "id").withColumn("place", near).filter(F.col("place") <= k + 1).collect():
        summary[r["cell"]].append((r["id"], r["dist"]))
    nearest = [(np.array([i for i, _ in s], np.int64), np.array([d for _, d in s])) for s in summary]
    counts = np.zeros(len(sphere.pivots) + 1, np.int64)
    for r in placed.groupBy("cell").agg(F.count("*").alias("n")).collect():
        counts[r["cell"]] = r["n"]  # rows in no cell are counted last
    asked = {r["q_cell"]: r["n"] for r in placed.filter("is_query").groupBy("q_cell").agg(F.count("*").alias("n")).collect()}
    # groups: cells along a chain of neighbours, filled up to `group` queries; a crowded cell has several
    group = max(group, -(-2 * size["asked"] // MOST_GROUPS))
    between = angles(sphere.pivots, sphere.pivots)
    chain, left = [min(asked)], set(asked) - {min(asked)}
    while left:
        open_ = np.array(sorted(left))
        chain.append(int(open_[between[chain[-1], open_].argmin()]))
        left.remove(chain[-1])
    first, parts, filled, groups = np.zeros(len(sphere.pivots), np.int64), np.ones(len(sphere.pivots), np.int64), group, 0
    for i in chain:
        parts[i] = -(-asked[i] // group)
        if parts[i] > 1 or filled + asked[i] > group:
            first[i], groups = groups, groups + parts[i]
            filled = asked[i] if parts[i] == 1 else group
        else:
            first[i], filled = groups - 1, filled + asked[i]

    def assign(batches):
        for batch in batches:
            cell, mixed = batch.column(2).to_numpy(), batch.column(3).to_numpy()
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(first[cell] + mixed % parts[cell], pa.int32())], ["id", "v", "g"])

    distinct = placed.filter("is_query").select("id", "v", "q_cell").dropDuplicates(["id", "v"])
    questions = cut(distinct.withColumn("h", F.pmod(F.xxhash64("id", "v"), F.lit(1 << 31))).mapInArrow(assign, "id bigint, v binary, g int"))

    def shell_of(key: tuple, rows: pa.Table) -> pa.Table:
        x = ball.value.queries(matrix(rows["v"].to_pylist(), dim))
        low, high = shells(ball.value, rows["id"].to_numpy(), x, nearest, k)
        return pa.table({"g": pa.array([key[0].as_py()], pa.int32()), "low": pa.array([low.tobytes()], pa.binary()), "high": pa.array([high.tobytes()], pa.binary())})

    low, high = np.full((groups, len(sphere.pivots)), np.inf, np.float32), np.full((groups, len(sphere.pivots)), -np.inf, np.float32)
    for r in questions.groupBy("g").applyInArrow(shell_of, "g int, low binary, high binary").toLocalIterator():
        low[r["g"]], high[r["g"]] = np.nextafter(np.frombuffer(r["low"]).astype(np.float32), np.float32(-np.inf)), np.nextafter(np.frombuffer(r["high"]).astype(np.float32), np.float32(np.inf))
    needed = low <= high
    blocks = np.maximum(1, -(-(needed @ counts[:-1] + counts[NOWHERE]) // block))
    known, together = spark.sparkContext.broadcast((low, high, blocks)), max(1, min(TOGETHER, block // 8))

    def send(batches):
        low, high, blocks = known.value
        turn: np.ndarray | None = None  # each group's next block: rows lie in files, so a task that runs again deals them alike
        for batch in batches:
            ids, cell, dist = batch.column(0).to_numpy(), batch.column(2).to_numpy(), batch.column(3).to_numpy()
            if turn is None:
                turn = (int(ids[0]) * 7919 + np.arange(len(blocks))) % blocks if len(ids) else None
            order = np.lexsort((dist, cell))
            to: dict[int, list[np.ndarray]] = {}
            starts = np.flatnonzero(np.diff(cell[order], prepend=-2))
            for a, b in zip(starts, [*starts[1:], len(order)], strict=True):
                own = order[a:b]
                j = cell[own[0]]
                if j == NOWHERE:
                    for g in range(len(blocks)):
                        to.setdefault(g, []).append(own)
                    continue
                some = np.flatnonzero(low[:, j] <= high[:, j])
                d = dist[own]
                for g, p, q in zip(some.tolist(), np.searchsorted(d, low[some, j], "left").tolist(), np.searchsorted(d, high[some, j], "right").tolist(), strict=True):
                    if p < q:
                        to.setdefault(g, []).append(own[p:q])
            pieces = [(g, at[k : k + together]) for g, some in to.items() for at in [np.concatenate(some)] for k in range(0, len(at), together)]
            if not pieces:
                continue
            place = []
            for g, _ in pieces:
                place.append(turn[g])
                turn[g] = (turn[g] + 1) % blocks[g]
            at, sizes = pa.array(np.concatenate([x for _, x in pieces])), np.array([len(x) for _, x in pieces])
            ends = pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32())
            cols = [pa.array([g for g, _ in pieces], pa.int32()), pa.array(place, pa.int32()), pa.array(sizes, pa.int64()), pa.ListArray.from_arrays(ends, batch.column(0).take(at)), pa.ListArray.from_arrays(ends, batch.column(1).take(at))]
            yield pa.RecordBatch.from_arrays(cols, ["g", "b", "n", "ids", "vs"])  # a row for each group and block: ids, and vectors as one list

    def ask(batches):
        blocks = known.value[2]
        for batch in batches:
            g = batch.column(2).to_numpy()
            at = np.repeat(np.arange(len(g)), blocks[g])
            b = np.arange(len(at)) - np.repeat(np.cumsum(blocks[g]) - blocks[g], blocks[g])
            take = pa.array(at)
            yield pa.RecordBatch.from_arrays([pa.array(g[at], pa.int32()), pa.array(b, pa.int32()), batch.column(0).take(take), batch.column(1).take(take)], ["g", "b", "id", "v"])

    sent = placed.select("id", "v", "cell", "dist").mapInArrow(send, "g int, b int, n bigint, ids array<bigint>, vs array<binary>")
    return Plan(sent, questions.mapInArrow(ask, "g int, b int, id bigint, v binary"), size["n"], groups, len(sphere.pivots), dim)


def top_k(
    vectors: DataFrame, is_query: Column, k: int = 5, scale: int = 256, id_col: str = "vec_id", vector: str = "embedding", pivots: int | None = None, group: int = GROUP, block: int = BLOCK
) -> DataFrame:
    """``query_id, rank, vec_id, score``: for each row where ``is_query`` the k rows of another id with the highest inner product of floor(scale * x).

    Exact, components of any size; ties to the smaller id; all rows if there are fewer than k. A score beyond a long is ranked as it is and given as the long nearest to it.
    Rows with a null id or vector, or a null or non-finite component take no part; missing components of shorter vectors count as zero. Repeated rows are
    candidates of their own, queries of one id are one query if their vectors are equal. An empty table gives an empty result.
    """
    plan = prepare(vectors, is_query, k, scale, id_col, vector, pivots, group, block)
    if plan is None:
        return vectors.sparkSession.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score bigint")
    dim = plan.dim

    def solve(data: pa.Table, asking: pa.Table) -> pa.Table:
        found = []
        if data.num_rows and asking.num_rows:
            ids = np.concatenate([v.values.to_numpy() for v in data["ids"]])
            found = solve_block(ids, [p for v in data["vs"].to_pylist() for p in v], asking["id"].to_numpy(), asking["v"].to_pylist(), k, dim)
        top, low = (1 << 63) - 1, -(1 << 63)
        return pa.table([pa.array([q for q, *_ in found], pa.int64()), pa.array([c for _, c, _ in found], pa.int64()), pa.array([min(max(s, low), top) for *_, s in found], pa.int64()), pa.array([_order_key(s) for *_, s in found], pa.binary())], ["query_id", "vec_id", "score", "beyond"])

    found = plan.sent.groupBy("g", "b").cogroup(plan.questions.groupBy("g", "b")).applyInArrow(solve, "query_id bigint, vec_id bigint, score bigint, beyond binary")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), F.desc("beyond"), "vec_id"))
    return found.withColumn("rank", place).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


#: The query's result in DuckDB's SQL over ``embeddings``.
SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM (
  SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e, c.e)::BIGINT AS score,
         row_number() OVER (PARTITION BY q.vec_id ORDER BY list_inner_product(q.e, c.e) DESC, c.vec_id) AS rank
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND c.vec_id <> q.vec_id)
WHERE rank <= 5"""
