"""Personal data: fixed patterns, and identifiers found by bootstrapped contexts.

Seed entities (what the fixed patterns find) induce lexical patterns: the two words before them. All identifier-like tokens
(six characters or more, three digits or more) and their contexts form a graph of patterns and instances, which Spark
scores in turns: a pattern by the share of its occurrences in the whole corpus that are known instances, an instance by
the patterns that hold it. What follows a pattern of high confidence is personal data too, though no fixed pattern fits it.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections import Counter
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from superstep.llm.common import map_batches
from superstep.plans.lineage import cut

KINDS = ("email", "ip", "card", "phone")
#: Confidence and distinct instances that a pattern needs, turns of scoring, accepted patterns in the model at most (more are an error).
CONFIDENCE, SUPPORT, TURNS, MAX_PATTERNS = 0.5, 3, 3, 100_000
#: A longer word is no context.
LONG = 64
#: Bits of the filter that keeps most other contexts out of the totals.
FILTER = 1 << 22

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)*")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_HINT = re.compile(r"[0-9@]")
_DIGITS = re.compile(r"[0-9]")
_TOKEN = re.compile(r"[^\x20\x09-\x0D]*[0-9][^\x20\x09-\x0D]*")
_BEFORE = re.compile(r"([^\x20\x09-\x0D]+)[\x20\x09-\x0D]+([^\x20\x09-\x0D]+)[\x20\x09-\x0D]+$")
_BLANKS = frozenset(" \t\n\x0b\x0c\r")
Span = tuple[int, int]


def emails(text: str) -> list[Span]:
    """Around each ``@``: the run of local characters before it, after the last match; then a domain with a dot. Linear, with the leftmost matches of the whole pattern."""
    out, end, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at)):
            out.append((start, m.end()))
            end = m.end()
        at = text.find("@", max(at + 1, end))
    return out


def addresses(text: str) -> list[Span]:
    """Four numbers with dots between: a chain of numbers gives its first four, then the next four."""
    out = []
    for m in _DOTTED.finditer(text):
        if m[0].count(".") < 3:
            continue
        at, parts = m.start(), m[0].split(".")
        for k in range(0, len(parts) - 3, 4):
            four = parts[k : k + 4]
            end = at + sum(map(len, four)) + 3
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in four):
                out.append((at, end))
            at = end + 1
    return out


def luhn(digits: str) -> bool:
    doubled = sum(sum(divmod(2 * int(d), 10)) for d in digits[-2::-2])
    return (doubled + sum(map(int, digits[-1::-2]))) % 10 == 0


def base_spans(text: str) -> list[list[Span]]:
    """Matches of each kind, in the order of ``KINDS``."""
    if not _HINT.search(text):
        return [[], [], [], []]
    mail = emails(text) if "@" in text else []
    if not _DIGITS.search(text):
        return [mail, [], [], []]
    cards = [m.span() for m in _CARD.finditer(text) if m.end() - m.start() >= 13 and 13 <= len(d := m[0].replace(" ", "").replace("-", "")) <= 19 and luhn(d)]
    phones = [m.span() for m in _PHONE.finditer(text) if 9 <= len(_DIGITS.findall(m[0])) <= 15] if "+" in text else []
    return [mail, addresses(text), cards, phones]


def token_starts(text: str, spans: list[Span]) -> list[int]:
    """For each span, in order of place, where the token begins that it begins in: signs before a span belong to its token. Linear: no sign is passed twice."""
    out, last, begin = [], 0, 0
    for a, _ in spans:
        at = a
        while at > last and text[at - 1] not in _BLANKS:
            at -= 1
        if at > last:
            begin = at
        out.append(begin)
        last = a
    return out


def context(text: str, start: int) -> tuple[str, str] | None:
    """The two words before a token's start, lower-cased; None without two, or with a long one."""
    m = _BEFORE.search(text, max(0, start - 4 * LONG), start)
    return (m[1].lower(), m[2].lower()) if m and len(m[1]) <= LONG and len(m[2]) <= LONG else None


def identifiers(text: str, known: list[list[Span]]) -> list[Span]:
    """Identifier-like tokens outside known spans, without the signs around them."""
    if not _DIGITS.search(text):
        return []
    taken, out, k = sorted(s for spans in known for s in spans), [], 0
    for m in _TOKEN.finditer(text):
        a, b = m.span()
        while a < b and not text[a].isalnum():
            a += 1
        while b > a and not text[b - 1].isalnum():
            b -= 1
        if b - a < 6 or len(_DIGITS.findall(text, a, b)) < 3:
            continue
        while k < len(taken) and taken[k][1] <= a:
            k += 1
        if not any(s < b and e > a for s, e in taken[max(0, k - 4) : k + 4]):
            out.append((a, b))
    return out


def _texts(docs: DataFrame, text: str) -> DataFrame:
    return docs.select(docs[text].alias("text")).filter("text IS NOT NULL")


def occurrences(docs: DataFrame, text: str = "text") -> DataFrame:
    """``pattern, instance, seed, n``: how often each identifier follows each context, ``seed`` if a fixed pattern found it.

    A context is what stands before the token; of several seeds in one token the first counts, so that an occurrence counts once.
    """

    def make():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            n: Counter = Counter()
            for t in batch.column(0).to_pylist():
                found = base_spans(t)
                for spans, seed in ((sorted(sum(found, [])), True), (identifiers(t, found), False)):
                    last = -1
                    for (a, b), at in zip(spans, token_starts(t, spans), strict=True):
                        if at != last and (c := context(t, at)):
                            n[f"{c[0]} {c[1]}", t[a:b].lower(), seed] += 1
                        last = at
            cols = zip(*n, strict=True) if n else ([], [], [])
            return pa.RecordBatch.from_arrays([*(pa.array(c, kind) for c, kind in zip(cols, (pa.string(), pa.string(), pa.bool_()), strict=True)), pa.array(n.values(), pa.int64())], ["pattern", "instance", "seed", "n"])

        return each

    return map_batches(_texts(docs, text), make, "pattern string, instance string, seed boolean, n bigint").groupBy("pattern", "instance").agg(F.max("seed").alias("seed"), F.sum("n").alias("n"))


def _slot(pattern: Column) -> Column:
    return (F.crc32(F.substring_index(pattern, " ", 1).cast("binary")) * 31 + F.crc32(F.substring_index(pattern, " ", -1).cast("binary"))) % FILTER


def totals(docs: DataFrame, patterns: DataFrame, text: str = "text") -> DataFrame:
    """``pattern, total`` for the contexts in ``patterns``: how often each stands before any word, in all documents.

    Exact for any number of patterns: a filter of ``FILTER`` bits (all that passes through the driver) keeps most other contexts
    from being counted, and a join leaves out the rest. With many patterns more is counted, nothing is lost.
    """
    bits = patterns.select(_slot(F.col("pattern")).alias("slot")).groupBy(F.floor(F.col("slot") / 32).cast("int").alias("at"))
    flags = np.zeros(FILTER // 32, np.uint32)
    for r in bits.agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("bigint"), (F.col("slot") % 32).cast("int"))).alias("bits")).collect():
        flags[r["at"]] = r["bits"]
    packed = flags.astype("<u4").tobytes()

    def make():
        wanted = np.unpackbits(np.frombuffer(packed, np.uint8), bitorder="little").view(bool)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            n: Counter = Counter()
            for t in batch.column(0).to_pylist():
                words = t.lower().encode().split()  # on bytes: ASCII white space only
                codes = np.fromiter(map(zlib.crc32, words), np.int64, len(words))
                hits = np.flatnonzero(wanted[(codes[:-2] * 31 + codes[1:-1]) % FILTER]).tolist()
                n.update([(words[k], words[k + 1]) for k in hits])
            return pa.RecordBatch.from_arrays([pa.array([f"{a.decode()} {b.decode()}" for a, b in n], pa.string()), pa.array(n.values(), pa.int64())], ["pattern", "total"])

        return each

    counted = map_batches(_texts(docs, text), make, "pattern string, total bigint").groupBy("pattern").agg(F.sum("total").alias("total"))
    return counted.join(patterns.select("pattern"), "pattern", "left_semi")


def bootstrap(docs: DataFrame, text: str = "text", confidence: float = CONFIDENCE, support: int = SUPPORT, turns: int = TURNS, max_patterns: int = MAX_PATTERNS) -> dict[str, float]:
    """Accepted patterns and their confidence. Counts cover every document, and every pattern with support is scored, in Spark; only accepted ones reach the driver.

    More than ``max_patterns`` accepted ones are an error.
    """
    graph = cut(occurrences(docs, text))
    often = cut(graph.groupBy("pattern").agg(F.count("*").alias("k")).filter(F.col("k") >= support))
    if not often.take(1):
        return {}
    total = totals(docs, often, text)
    edges = cut(graph.join(total, "pattern").select("pattern", "instance", "seed", "n", "total"))
    known = edges.select("instance", F.col("seed").cast("double").alias("belief")).groupBy("instance").agg(F.max("belief").alias("belief"))
    for _ in range(turns):
        scored = edges.join(known, "instance").groupBy("pattern").agg(
            (F.sum(F.col("n") * F.col("belief")) / F.first("total")).alias("trust"), F.sum(F.when(F.col("belief") >= 0.5, 1).otherwise(0)).alias("k")
        )
        trusted = cut(scored.filter(F.col("k") >= support).select("pattern", F.least("trust", F.lit(1.0)).alias("trust")))
        doubt = F.sum(F.log(1 - F.least(F.coalesce("trust", F.lit(0.0)), F.lit(0.999))))
        known = cut(edges.join(trusted, "pattern", "left").groupBy("instance").agg(F.greatest(F.max(F.col("seed").cast("double")), 1 - F.exp(doubt)).alias("belief")))
    accepted = trusted.filter(F.col("trust") >= confidence).limit(max_patterns + 1).collect()
    if len(accepted) > max_patterns:
        raise ValueError(f"more than {max_patterns} accepted patterns")
    return {r["pattern"]: r["trust"] for r in accepted}


def all_spans(text: str, patterns: Iterable[str]) -> list[list[Span]]:
    """Base spans, then those that patterns add."""
    found = base_spans(text)
    if not patterns:
        return [*found, []]
    more = identifiers(text, found)
    return [*found, [s for s, at in zip(more, token_starts(text, more), strict=True) if (c := context(text, at)) and f"{c[0]} {c[1]}" in patterns]]


def _joined(spans: list[list[Span]], names: tuple[str, ...]) -> str:
    return ",".join(f"{name}:{a}:{b}" for name, own in zip(names, spans, strict=True) for a, b in own)


def find(docs: DataFrame, patterns: dict[str, float], text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """``id_col, n_email, n_ip, n_card, n_phone, base_sha256, spans`` for every row; a null text is empty.

    Spans are code points, end exclusive; those that patterns add are of kind ``context`` and come last. No shuffle; repeated rows stay repeated, a null id stays null.
    """
    chosen = frozenset(patterns)

    def make():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [all_spans(t or "", chosen) for t in batch.column(1).to_pylist()]
            counts = [pa.array([len(f[k]) for f in found], pa.int64()) for k in range(4)]
            sha = pa.array([hashlib.sha256(_joined(f[:4], KINDS).encode()).hexdigest() for f in found], pa.string())
            spans = pa.array([_joined(f, (*KINDS, "context")) for f in found], pa.string())
            return pa.RecordBatch.from_arrays([batch.column(0), *counts, sha, spans], ["id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"])

        return each

    rows = docs.select(docs[id_col].cast("bigint").alias("id"), docs[text].alias("text"))
    return map_batches(rows, make, "id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string").withColumnRenamed("id", id_col)


def masked(text: str, spans: list[list[Span]]) -> str:
    """The text with each span replaced by its kind; overlapping spans give one mark, of the first."""
    marks, out, at = sorted((a, b, name) for name, own in zip((*KINDS, "context"), spans, strict=True) for a, b in own), [], 0
    for a, b, name in marks:
        if a >= at:
            out += [text[at:a], f"<{name.upper()}>"]
        at = max(at, b)
    return "".join([*out, text[at:]]) if marks else text


def redact(docs: DataFrame, patterns: dict[str, float], text: str = "text") -> DataFrame:
    """``docs`` with ``text`` masked; all other columns as they are."""
    chosen, names = frozenset(patterns), docs.columns
    place = names.index(text)

    def make():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            new = pa.array([None if t is None else masked(t, all_spans(t, chosen)) for t in batch.column(place).to_pylist()], pa.string())
            return pa.RecordBatch.from_arrays([new if k == place else c for k, c in enumerate(batch.columns)], batch.schema.names)

        return each

    return map_batches(docs, make, docs.schema)
