"""Toxicity by a factorization machine over hashed terms.

A text's terms (its distinct lower-cased words, their beginnings, and beginnings that are dense in it) are hashed into buckets. The score is a bias, a weight
for each bucket, and for each pair of buckets the product of their factors, which learn what a weight alone can't: that
an insult beside the mention of a group counts for more than both apart. Buckets enter the machine by what they tell alone, or by what
they tell with another one beyond what weights can say.
"""

from __future__ import annotations

import functools
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from superstep.llm.common import letter_classes, map_batches
from superstep.plans.lineage import cut

#: Buckets, factors; labelled documents of each label that are learned from, about (the bound of the training sample).
BUCKETS, FACTORS, PER_LABEL = 1 << 18, 4, 3000
#: Buckets that tell the labels apart by this many standard errors enter the machine.
LEAST_Z = 4.5
#: Among so many of the most varying buckets pairs are looked at; so many at most enter by a pair, whose evidence is so many times the greatest found with shuffled labels.
PAIRED, JOINT, ABOVE = 2048, 128, 1.5
#: A bucket in fewer labelled documents teaches nothing.
LEAST_DOCS = 4
#: Lengths of the beginnings that are terms beside whole words.
BEGINNINGS = (3, 4, 5, 6, 7)
#: A beginning that stands on two words or more, and on one word in so many at least, is one more term.
DENSE = 128
#: Code points hashed at once.
CHUNK = 1 << 20
_BASE = 0x9E3779B97F4A7C15


@functools.lru_cache(maxsize=1)
def _powers() -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse, modulo 2**64."""
    up = np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(2 * CHUNK, _BASE, np.uint64)]))
    down = np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(2 * CHUNK, pow(_BASE, -1, 1 << 64), np.uint64)]))
    return up, down


def _pieces(text: str) -> list[str]:
    """A long text in parts of about ``CHUNK`` code points, cut where no word goes on (or, in an endless word, anywhere)."""
    out, at = [], 0
    while len(text) - at > CHUNK:
        end = at + CHUNK
        while end > at + CHUNK // 2 and text[end - 1].isalpha():
            end -= 1
        end = end if end > at + CHUNK // 2 else at + CHUNK
        out.append(text[at:end])
        at = end
    return [*out, text[at:]]


def _mixed(h: np.ndarray) -> np.ndarray:
    """Buckets of hashes."""
    return ((h ^ h >> np.uint64(29)) * np.uint64(_BASE) >> np.uint64(46)).astype(np.int64)


def _hashed(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``text's place, hash`` of every word and every beginning of texts that fit a chunk together: sums of letters times powers give all hashes at once."""
    up, down = _powers()
    codes = np.concatenate([letter_classes()[np.frombuffer("\n".join(texts).encode("utf-32-le", "replace"), np.uint32)], [1]]).astype(np.uint64)
    letter = codes > 1
    starts = np.flatnonzero(letter & ~np.concatenate([[False], letter[:-1]]))
    ends = np.flatnonzero(letter[:-1] & ~letter[1:]) + 1
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(codes * up[: len(codes)])])
    owner = np.searchsorted(np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1), starts, "right")
    words = (sums[ends] - sums[starts]) * down[starts]
    hashes, owners = [], []
    for n in BEGINNINGS:
        long = ends - starts > n
        at = starts[long]
        hashes.append((sums[at + n] - sums[at]) * down[at] ^ np.uint64(n << 56))
        owners.append(owner[long])
    return owner, words, np.concatenate(owners), np.concatenate(hashes)


def terms(texts: list[str], known: np.ndarray | None = None) -> list[np.ndarray]:
    """Buckets of each whole text, each once, ascending; only ``known`` ones if given. Terms are words, their beginnings, and beginnings that are dense in the text."""
    parts = [(k, p) for k, t in enumerate(texts) for p in _pieces(t)]
    found: list[np.ndarray] = []
    begun: list[tuple[np.ndarray, np.ndarray]] = []
    n_words = np.zeros(len(texts), np.int64)
    some: list[tuple[int, str]] = []
    size = 0
    for k, p in [*parts, (-1, "")]:
        if some and (k < 0 or size + len(p) > CHUNK):
            of = np.array([k for k, _ in some])
            place, words, at, starts = _hashed([t for _, t in some])
            n_words += np.bincount(of[place], minlength=len(texts))
            bucket, first = _mixed(words), _mixed(starts)
            found.append(np.unique(np.concatenate([of[place] * BUCKETS + bucket, of[at] * BUCKETS + first])))
            begun.append(np.unique(of[at] * BUCKETS + first, return_counts=True))
            some, size = [], 0
        some.append((k, p))
        size += len(p) + 1
    if not found:
        return []
    keys, place = np.unique(np.concatenate([a for a, _ in begun]), return_inverse=True)
    times = np.bincount(place, np.concatenate([n for _, n in begun]), len(keys)).astype(np.int64)
    dense = keys[(times >= 2) & (times * DENSE >= n_words[keys // BUCKETS])]
    flat = np.concatenate([*found, dense // BUCKETS * BUCKETS + _mixed((dense % BUCKETS).astype(np.uint64) ^ np.uint64(1 << 60))])
    flat = np.unique(flat if known is None else flat[known[flat % BUCKETS]])
    return np.split(flat % BUCKETS, np.searchsorted(flat, np.arange(1, len(texts)) * BUCKETS))


@dataclass
class Machine:
    bias: float
    weight: np.ndarray
    factor: np.ndarray
    #: Whether a bucket is in the machine at all.
    known: np.ndarray

    def scores(self, texts: list[str | None]) -> list[float]:
        return [self._of(x) for x in terms([t or "" for t in texts], self.known)]

    def _of(self, x: np.ndarray) -> float:
        """From known buckets ``x``: the pairs' sum is divided by the root of their number, so long texts aren't louder."""
        v = self.factor[x]
        pairs = 0.5 * (v.sum(0) ** 2 - (v * v).sum(0)).sum() / np.sqrt(max(1, len(x)))
        return float(1 / (1 + np.exp(-np.clip(self.bias + self.weight[x].sum() + pairs, -30, 30))))


def gradient(weight: np.ndarray, factor: np.ndarray, bias: float, rows: list[np.ndarray], labels: np.ndarray) -> tuple[float, np.ndarray, np.ndarray, np.ndarray, float]:
    """Summed logistic loss of ``rows`` (not empty ones); then the places they touch, and the gradient for the weights and factors there and for the bias."""
    x = np.concatenate(rows)
    size = np.fromiter(map(len, rows), np.int64, len(rows))
    doc, starts, root = np.repeat(np.arange(len(rows)), size), np.cumsum(size) - size, np.sqrt(size)
    v = factor[x]
    sums = np.add.reduceat(v, starts)
    z = np.clip(bias + np.add.reduceat(weight[x], starts) + 0.5 * (sums**2 - np.add.reduceat(v * v, starts)).sum(1) / root, -30, 30)
    g = 1 / (1 + np.exp(-z)) - labels
    at, place = np.unique(x, return_inverse=True)
    each = (g / root)[doc, None] * (sums[doc] - v)
    for_factor = np.zeros((len(at), factor.shape[1]))
    np.add.at(for_factor, place, each)
    return float((np.logaddexp(0, z) - labels * z).sum()), at, np.bincount(place, g[doc], len(at)), for_factor, float(g.sum())


def standard_errors(both: np.ndarray, in_toxic: np.ndarray, n: int, n_toxic: int) -> np.ndarray:
    """By how many standard errors each bucket's share differs between the labels; from the documents it is in, and those of them that are toxic."""
    share = both / n
    return (in_toxic / n_toxic - (both - in_toxic) / (n - n_toxic)) / np.sqrt(np.maximum(share * (1 - share), 1e-9) * (1 / n_toxic + 1 / (n - n_toxic)))


def joint(rows: list[np.ndarray], labels: np.ndarray, alone: np.ndarray, varying: np.ndarray, most: int = JOINT, above: float = ABOVE, seed: int = 3) -> np.ndarray:
    """Buckets of ``varying`` that tell the labels apart in a pair: the product of two (centred) goes with what a linear fit on the buckets ``alone`` leaves of the label.

    What such products reach by chance is taken from shuffled residuals; a pair counts from ``above`` times that on.
    """

    def table(buckets: np.ndarray) -> np.ndarray:
        out, place = np.zeros((len(rows), len(buckets)), np.float32), np.full(BUCKETS, -1)
        place[buckets] = np.arange(len(buckets))
        for r, x in enumerate(rows):
            c = place[x]
            out[r, c[c >= 0]] = 1
        return out

    rest = labels - labels.mean()
    if len(alone):
        a = np.concatenate([table(alone), np.ones((len(rows), 1), np.float32)], 1)
        rest = labels - a @ np.linalg.solve(a.T @ a + np.eye(a.shape[1], dtype=np.float32), a.T @ labels)
    if not len(varying) or not rest.std():
        return np.zeros(0, np.int64)
    rest = ((rest - rest.mean()) / rest.std()).astype(np.float32)
    m = table(varying)
    m = (m - m.mean(0)) / np.maximum(m.std(0), 1e-6)

    def evidence(label: np.ndarray) -> np.ndarray:
        z = np.abs((m * label[:, None]).T @ m) / np.sqrt(len(rows))
        np.fill_diagonal(z, 0)
        return z.max(1)

    rng = np.random.default_rng(seed)
    chance = max(evidence(rng.permutation(rest)).max() for _ in range(2))
    found = evidence(rest)
    best = np.argsort(-found, kind="stable")[:most]
    return varying[best[found[best] >= above * chance]]


def select(counts: list[tuple[int, int, int]], n: int, n_toxic: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets that tell alone, and the most varying ones, from ``bucket, documents, toxic documents``."""
    bucket, both, in_toxic = (np.array(c, np.int64) for c in zip(*sorted(counts), strict=True)) if counts else (np.zeros(0, np.int64),) * 3
    alone = bucket[np.abs(standard_errors(both, in_toxic, n, n_toxic)) >= LEAST_Z]
    order = np.argsort(-both * (n - both), kind="stable")[:PAIRED]
    return alone, np.sort(bucket[order[(both * (n - both))[order] > 0]])


def constant(labels: np.ndarray) -> Machine:
    """The same score for every text: the share of toxic ones."""
    share = (labels.sum() + 1) / (len(labels) + 2)
    return Machine(float(np.log(share / (1 - share))), np.zeros(BUCKETS, np.float32), np.zeros((BUCKETS, FACTORS), np.float32), np.zeros(BUCKETS, bool))


def fit(rows: list[np.ndarray], labels: np.ndarray, known: np.ndarray, rounds: int = 30, rate: float = 0.1, decay: float = 2e-3, factors: int = FACTORS, seed: int = 7) -> Machine:
    """AdaGrad over mini-batches, in a fixed order, on the buckets ``known`` (ascending)."""
    if not len(rows) or labels.min() == labels.max():
        return constant(labels)
    rng = np.random.default_rng(seed)
    place = np.full(BUCKETS, -1)
    place[known] = np.arange(len(known))
    own = [p[p >= 0] for p in (place[x] for x in rows)]
    bias = float(np.log(labels.mean() / (1 - labels.mean())))
    weight, factor = np.zeros(len(known)), rng.normal(0, 0.05, (len(known), factors))
    sw, sf = np.full(len(known), 1e-2), np.full((len(known), factors), 1e-2)
    for _ in range(rounds):
        order = rng.permutation(len(own))
        for k in range(0, len(order), 64):
            some = [j for j in order[k : k + 64] if len(own[j])]
            if not some:
                continue
            _, at, gw, gf, gb = gradient(weight, factor, bias, [own[j] for j in some], labels[some])
            gf += decay * factor[at]
            sw[at] += gw**2
            sf[at] += gf**2
            weight[at] -= rate * gw / np.sqrt(sw[at])
            factor[at] -= rate * gf / np.sqrt(sf[at])
            bias -= 0.02 * gb / len(some)
    w, v, there = np.zeros(BUCKETS, np.float32), np.zeros((BUCKETS, factors), np.float32), np.zeros(BUCKETS, bool)
    w[known], v[known], there[known] = weight, factor, True
    return Machine(bias, w, v, there)


def learn(docs: DataFrame, labels: DataFrame, allowed: Column, text: str = "text", id_col: str = "doc_id", label: str = "toxic", per_label: int = PER_LABEL) -> Machine:
    """A machine from about ``per_label`` labelled documents of each label, chosen by a hash of the id among rows of ``labels`` where ``allowed``.

    A document with rows of both labels counts as 1; null labels and ids teach nothing; without rows of both labels every text gets the same score.
    The driver gets a count for each bucket and, of each document of the sample, only buckets that may enter: what it holds is bounded by ``BUCKETS`` and by ``per_label`` times ``PAIRED`` and those that tell alone.
    """
    marks = labels.filter(allowed).select(labels[id_col].alias("id"), labels[label].alias("y")).filter("id IS NOT NULL AND y IS NOT NULL").groupBy("id").agg(F.max((F.col("y") > 0).cast("int")).alias("y"))
    n = {r["y"]: r["n"] for r in marks.groupBy("y").agg(F.count("*").alias("n")).collect()}
    scale = 1 << 30
    most = F.when(F.col("y") == 1, min(scale, per_label * scale // max(1, n.get(1, 0)) + 1)).otherwise(min(scale, per_label * scale // max(1, n.get(0, 0)) + 1))
    sample = marks.filter(F.pmod(F.xxhash64("id"), F.lit(scale)) < most)  # bounded by per_label, so it may be broadcast
    rows = docs.select(docs[id_col].alias("id"), F.coalesce(docs[text], F.lit("")).alias("text")).join(F.broadcast(sample), "id").dropDuplicates(["text", "y"])

    def make():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = terms(batch.column(1).to_pylist())
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array([x.astype(np.int32) for x in found], pa.list_(pa.int32()))], ["y", "terms"])

        return each

    found = cut(map_batches(rows.select("y", "text"), make, "y int, terms array<int>"))
    size = found.agg(F.count("*").alias("n"), F.coalesce(F.sum("y"), F.lit(0)).alias("toxic")).first()
    if size["toxic"] in (0, size["n"]):
        return constant(np.repeat([1.0, 0.0], [size["toxic"], size["n"] - size["toxic"]]))
    counted = found.select("y", F.explode("terms").alias("bucket")).groupBy("bucket").agg(F.count("*").alias("n"), F.sum("y").alias("toxic")).filter(F.col("n") >= LEAST_DOCS)
    alone, varying = select([tuple(r) for r in counted.collect()], size["n"], size["toxic"])
    may = np.zeros(BUCKETS, bool)
    may[alone] = may[varying] = True
    flags = np.packbits(may).tobytes()

    def make_short():
        wanted = np.unpackbits(np.frombuffer(flags, np.uint8)).astype(bool)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            kept = [x[wanted[x]] for x in (v.values.to_numpy() for v in batch.column(1))]
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array([x.tobytes() for x in kept], pa.binary())], ["y", "terms"])

        return each

    got = sorted((bytes(r["terms"]), r["y"]) for r in map_batches(found, make_short, "y int, terms binary").collect())
    own, y = [np.frombuffer(b, np.int32).astype(np.int64) for b, _ in got], np.array([y for _, y in got], np.float32)
    return fit(own, y, np.union1d(alone, joint(own, y, alone, varying)))


def score(docs: DataFrame, machine: Machine, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """``id_col, score`` (0 to 1) for every row; a null or empty text has the bias alone. No shuffle; repeated rows stay repeated."""
    held = docs.sparkSession.sparkContext.broadcast(machine)

    def make():
        model = held.value

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array(model.scores(batch.column(1).to_pylist()), pa.float64())], ["id", "score"])

        return each

    rows = docs.select(docs[id_col].cast("bigint").alias("id"), docs[text].alias("text"))
    return map_batches(rows, make, "id bigint, score double").withColumnRenamed("id", id_col)
