"""SimHash near-duplicates over a vantage-point tree.

A fingerprint holds, for each of 64 bits, whether most of a text's three-word shingles have it in their hash. Two
fingerprints link where few bits differ. Distinct fingerprints are dealt into shards by the top of a vantage-point tree:
at each node a vantage fingerprint and the median Hamming distance to it. The triangle inequality says which side of a
node can hold a link of a given fingerprint; where both can, it goes to its own side as a member and to the other as a
visitor. Inside a shard the tree is carried on, members and visitors going down together, until few members are left to
compare with. A shard gives a spanning forest of its links, never all pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superstep.llm.common import map_batches
from superstep.operators.contract import star_components
from superstep.plans.lineage import cut

WIDTH, SEED, RADIUS = 3, 42, 3
#: Fingerprints that vantages are chosen among: the bound of the index's sample.
SAMPLE = 4096
#: Members of a shard, about, and levels of the shared part of the tree, at most.
SHARD, LEVELS = 16_384, 10
#: Members below which a shard compares instead of splitting.
LEAF = 24


def fingerprint(text: bytes | None, width: int = WIDTH, seed: int = SEED, chunk: int = 1 << 16) -> int:
    """The 64 bits of a whole text in UTF-8; zero without a word."""
    words = (text or b"").lower().split()  # on bytes: A-Z and ASCII white space only
    if not words:
        return 0
    if len(words) < width:
        return xxhash.xxh64_intdigest(b" ".join(words), seed)
    flat = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = np.concatenate([[0], ends[:-1]])
    n = len(words) - width + 1
    ones = np.zeros(64, np.int64)
    hashed = xxhash.xxh64_intdigest
    for at in range(0, n, chunk):
        a, b = starts[at : min(n, at + chunk)].tolist(), (ends[at + width - 1 : min(n, at + chunk) + width - 1] - 1).tolist()
        h = np.array([hashed(flat[i:j], seed) for i, j in zip(a, b, strict=True)], np.uint64)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int32)
    return int.from_bytes(np.packbits(2 * ones > n, bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, text: str = "text", id_col: str = "doc_id", width: int = WIDTH) -> DataFrame:
    """``id, fp`` (a signed long with the fingerprint's bits) for every row; null and wordless texts have zero."""

    def make():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = np.array([fingerprint(t, width) for t in batch.column(1).to_pylist()], np.uint64).view(np.int64)
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.int64())], ["id", "fp"])

        return each

    return map_batches(docs.select(docs[id_col].cast("bigint").alias("id"), docs[text].cast("binary").alias("text")), make, "id bigint, fp bigint")


def plant(sample: np.ndarray, levels: int) -> list[tuple[int, int]]:
    """The shared top of the tree, from a sample: a vantage and a median for each node, by breadth first. Empty nodes repeat their parent's vantage."""
    nodes: list[tuple[int, int]] = []
    layer = [sample]
    for _ in range(levels):
        below = []
        for own in layer:
            if len(own) == 0:
                nodes.append((0, 32))
                below += [own, own]
                continue
            tries = own[:: max(1, len(own) // 8)][:8]
            away = np.bitwise_count(own[None, :] ^ tries[:, None])
            best = int(away.astype(np.int64).var(1).argmax())  # distances that spread most leave fewest near the median
            middle = int(np.median(away[best]))
            nodes.append((int(tries[best]), middle))
            below += [own[away[best] <= middle], own[away[best] > middle]]
        layer = below
    return nodes


def deal(fps: np.ndarray, nodes: list[tuple[int, int]], radius: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """``shard, members, visitors`` for every shard that fingerprints reach."""
    inner = len(nodes)
    stack = [(0, fps, np.zeros(0, np.uint64))]
    while stack:
        node, own, guests = stack.pop()
        if node >= inner:
            if len(own) or len(guests):
                yield node - inner, own, guests
            continue
        vantage, middle = nodes[node]
        a, b = np.bitwise_count(own ^ np.uint64(vantage)).astype(np.int64), np.bitwise_count(guests ^ np.uint64(vantage)).astype(np.int64)
        near = a <= middle
        stack.append((2 * node + 1, own[near], np.concatenate([guests[b <= middle + radius], own[~near & (a <= middle + radius)]])))
        stack.append((2 * node + 2, own[~near], np.concatenate([guests[b > middle - radius], own[near & (a > middle - radius)]])))


class Forest:
    """Union-find over positions, filled with arrays of pairs; it keeps the pairs that joined something."""

    def __init__(self, n: int):
        self.up, self.kept = np.arange(n), []

    def roots(self, at: np.ndarray) -> np.ndarray:
        root = self.up[at]
        while (self.up[root] != root).any():
            root = self.up[root]
        self.up[at] = root
        return root

    def join(self, a: np.ndarray, b: np.ndarray) -> None:
        while len(a):
            x, y = self.roots(a), self.roots(b)
            apart = x != y
            a, b, x, y = a[apart], b[apart], x[apart], y[apart]
            low, high = np.minimum(x, y), np.maximum(x, y)
            _, first = np.unique(high, return_index=True)  # each root hooks to one smaller root, so no cycle
            self.up[high[first]] = low[first]
            self.kept.append((a[first], b[first]))


def links(members: np.ndarray, visitors: np.ndarray, radius: int = RADIUS, leaf: int = LEAF) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of all links of members with members and visitors, as two arrays of fingerprints."""
    every = np.concatenate([members, visitors])
    forest, rng = Forest(len(every)), np.random.default_rng(0)
    stack = [(np.arange(len(members)), np.arange(len(every)))]
    while stack:
        own, all_ = stack.pop()  # positions; all_ holds own
        if not len(own) or len(all_) < 2:
            continue
        if len(own) > leaf:
            at = own[rng.integers(len(own))]
            a, b = np.bitwise_count(every[own] ^ every[at]), np.bitwise_count(every[all_] ^ every[at]).astype(np.int64)
            middle = min(int(np.median(a)), int(a.max()) - 1)  # the vantage is on the near side, the farthest on the other
            near = a <= middle
            stack.append((own[near], all_[b <= middle + radius]))
            stack.append((own[~near], all_[b > middle - radius]))
            continue
        for k in range(0, len(own), 256):
            some = own[k : k + 256]
            step = max(1, (1 << 18) // len(some))
            for j in range(0, len(all_), step):
                part = all_[j : j + step]
                hit = np.bitwise_count(every[some][:, None] ^ every[part][None, :]) <= radius
                x, y = np.nonzero(hit)
                x, y = some[x], part[y]
                apart = x != y
                forest.join(x[apart], y[apart])
    if not forest.kept:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint64)
    return every[np.concatenate([x for x, _ in forest.kept])], every[np.concatenate([y for _, y in forest.kept])]


def components(prints: DataFrame, radius: int = RADIUS) -> DataFrame:
    """``fp, component_id`` for every distinct ``fp`` of ``prints`` (columns ``id, fp``): the smallest id among all fingerprints linked with it.

    Equal fingerprints are one row before anything is dealt out, so a group of copies costs as much as one document.
    """
    owners = cut(prints.groupBy("fp").agg(F.min("id").alias("owner")))
    n = owners.count()
    levels = max(0, min(LEVELS, int(np.ceil(np.log2(max(1, n) / SHARD)))))
    sample = np.array([r[0] for r in owners.select("fp").orderBy(F.xxhash64("fp"), "fp").limit(SAMPLE).collect()], np.int64).view(np.uint64) if levels else np.zeros(0, np.uint64)
    nodes = plant(sample, levels)

    def route(batches):
        for batch in batches:
            fps = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            out = list(deal(fps, nodes, radius))
            yield pa.RecordBatch.from_arrays([pa.array([s for s, *_ in out], pa.int32()), pa.array([a.tobytes() for _, a, _ in out], pa.binary()), pa.array([b.tobytes() for *_, b in out], pa.binary())], ["shard", "members", "visitors"])

    def solve(rows: pa.Table) -> pa.Table:
        read = lambda name: np.frombuffer(b"".join(rows[name].to_pylist()), np.uint64)
        a, b = links(read("members"), read("visitors"), radius)
        return pa.table({"src": pa.array(a.view(np.int64), pa.int64()), "dst": pa.array(b.view(np.int64), pa.int64())})

    packed = owners.select("fp").mapInArrow(route, "shard int, members binary, visitors binary")  # a row for each task and shard
    edges = packed.groupBy("shard").applyInArrow(solve, "src bigint, dst bigint").distinct()
    found = cut(star_components(edges))  # fingerprints with a link: id, component
    joined = owners.join(found, owners["fp"] == found["id"], "left").select("fp", "owner", "component")
    lone = joined.filter("component IS NULL").select("fp", F.col("owner").alias("component_id"))
    linked = joined.filter("component IS NOT NULL")
    least = linked.groupBy("component").agg(F.min("owner").alias("component_id"))
    return lone.unionByName(linked.join(least, "component").select("fp", "component_id"))


def near_duplicates(docs: DataFrame, text: str = "text", id_col: str = "doc_id", width: int = WIDTH, radius: int = RADIUS) -> DataFrame:
    """``id_col, fingerprint, component_id`` for every row.

    Fingerprint: 16 lowercase hex digits. A null or wordless text has fingerprint zero and links like any other. Rows with a
    null id get a class, the smallest id of which is taken over the others (null if it has no other); repeated rows stay repeated.
    """
    prints = cut(fingerprints(docs, text, id_col, width))
    groups = components(prints, radius)
    hexed = F.lower(F.lpad(F.hex("fp"), 16, "0"))
    return prints.join(groups, "fp").select(F.col("id").alias(id_col), hexed.alias("fingerprint"), "component_id")


