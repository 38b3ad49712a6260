"""Byte-level BPE, encoding and decoding, by a contiguous rank array.

A word of n bytes is held as two plain arrays: its parts (token ids between boundaries) and the merge rank of every
adjacent pair. The smallest rank is searched, its boundary deleted, and the two ranks beside it looked up again, until no
pair has a rank. Words are short, so a scan beats any clever structure; many words are worked on at once, one row of a
matrix each. A word of more than ``WIDE`` bytes (a text without spaces) goes to a heap over the same ranks, which
gives the same parts in n log n steps.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import json
import re
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from superstep.llm.common import map_batches

WIDE = 64
NONE = np.int32(2**31 - 1)

#: White space as the Unicode property has it, and the letters, numbers and spaces below U+0100.
SPACE = r"\x09-\x0d\x20\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
LATIN = (r"A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\xff", r"0-9\xb2\xb3\xb9\xbc-\xbe", r"\x09-\x0d\x20\x85\xa0")
ENDINGS = "'s|'t|'re|'ve|'m|'ll|'d"


def word_pattern(letter: str, number: str, space: str) -> str:
    """Endings, then runs of letters, numbers or signs with at most one space before; then white space, the last of which goes to a word after it."""
    return rf"{ENDINGS}| ?[{letter}]+| ?[{number}]+| ?[^{space}{letter}{number}]+|[{space}]+(?![^{space}])|[{space}]+"


def byte_letters() -> dict[str, int]:
    """The letter that stands for each byte in a byte-level vocabulary: printable Latin-1 itself, the rest from U+0100 on, in order."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    moved = [b for b in range(256) if b not in own]
    return {chr(b): b for b in own} | {chr(256 + k): b for k, b in enumerate(moved)}


class ByteBpe:
    """A byte-level BPE vocabulary file. ``encode`` gives ids, ``decode`` the text; both as the file's own library does, special strings included."""

    def __init__(self, path: str, cache_words: int = 250_000):
        spec = json.load(open(path, encoding="utf-8"))
        letters, vocab = byte_letters(), spec["model"]["vocab"]
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.bytes_of = {i: bytes(letters[c] for c in token) for token, i in vocab.items() if token not in self.special}
        self.bytes_of |= {i: s.encode() for s, i in self.special.items()}
        by_byte = {b[0]: i for i, b in self.bytes_of.items() if len(b) == 1}
        self.byte_id = np.array([by_byte[b] for b in range(256)], np.int32)
        merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        left, right, joined = (np.array(x, np.int64) for x in zip(*((vocab[a], vocab[b], vocab[a + b]) for a, b in merges), strict=True))
        self.made = np.append(joined.astype(np.int32), 0)
        keys = left << 32 | right
        keys, rank = np.unique(keys, return_index=True)  # the first rule of a pair counts
        self.rank_of = dict(zip(keys.tolist(), rank.tolist(), strict=True))
        self._fill(keys, rank)
        self.any_words = regex.compile(word_pattern(r"\p{L}", r"\p{N}", SPACE)).findall
        self.latin_words = re.compile(word_pattern(*LATIN)).findall
        self.cut_special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.cache: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}
        self.cache_words = cache_words
        self.number = list(range(max(self.bytes_of) + 1))  # one object for each id
        self.text_of = {i: str(i) for i in self.bytes_of}

    def _fill(self, keys: np.ndarray, ranks: np.ndarray, bits: int = 20) -> None:
        """An open table of pair keys, probed for whole arrays at once."""
        self.bits, size = bits, 1 << bits
        self.slot_key, self.slot_rank = np.full(size, -1, np.int64), np.full(size, NONE, np.int32)
        left, at, self.probes = np.arange(len(keys)), self._slot(keys), 0
        while len(left):
            self.probes += 1
            free = left[self.slot_key[at[left]] < 0]
            self.slot_key[at[free]] = keys[free]
            won = free[self.slot_key[at[free]] == keys[free]]
            self.slot_rank[at[won]] = ranks[won]
            left = left[self.slot_key[at[left]] != keys[left]]
            at[left] = (at[left] + 1) & (size - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        keys = left.astype(np.int64) << 32 | right
        at = self._slot(keys)
        out = np.where(self.slot_key[at] == keys, self.slot_rank[at], NONE)
        open_ = np.flatnonzero((self.slot_key[at] != keys) & (self.slot_key[at] >= 0))
        for _ in range(self.probes - 1):
            if not len(open_):
                break
            at[open_] = (at[open_] + 1) & ((1 << self.bits) - 1)
            hit = open_[self.slot_key[at[open_]] == keys[open_]]
            out[hit] = self.slot_rank[at[hit]]
            open_ = open_[(self.slot_key[at[open_]] != keys[open_]) & (self.slot_key[at[open_]] >= 0)]
        return out

    def _many(self, words: list[bytes], width: int) -> list[tuple[int, ...]]:
        """Words of at most ``width`` bytes, a row each."""
        n = len(words)
        size = np.fromiter(map(len, words), np.int64, n)
        raw = np.array(words, f"S{width}").view(np.uint8).reshape(n, width)
        parts = np.concatenate([self.byte_id[raw], np.zeros((n, 1), np.int32)], 1)
        col = np.arange(width)
        ranks = np.full((n, width + 1), NONE, np.int32)
        there = col[None, : width - 1] < (size - 1)[:, None]
        ranks[:, : width - 1][there] = self.ranks(parts[:, : width - 1][there], parts[:, 1:width][there])
        done, final = np.zeros((n, width + 1), np.int32), size.copy()
        row = np.arange(n)
        wide = np.arange(width + 1)[None, :]
        while len(row):
            at = ranks.argmin(1)
            low = ranks[np.arange(len(row)), at]
            if (over := low == NONE).any():
                done[row[over]], final[row[over]] = parts[over], size[over]
                go = ~over
                row, parts, ranks, size, at, low = row[go], parts[go], ranks[go], size[go], at[go], low[go]
                if not len(row):
                    break
            each = np.arange(len(row))
            parts[each, at] = self.made[low]
            parts = np.take_along_axis(parts, np.minimum(wide + (wide > at[:, None]), width), 1)  # the boundary after the merged part goes
            ranks = np.take_along_axis(ranks, np.minimum(wide + (wide >= at[:, None]), width), 1)
            size = size - 1
            before = at > 0
            ranks[each[before], at[before] - 1] = self.ranks(parts[each[before], at[before] - 1], parts[each[before], at[before]])
            after = at < size - 1
            ranks[each[after], at[after]] = self.ranks(parts[each[after], at[after]], parts[each[after], at[after] + 1])
        number = self.number.__getitem__
        return [tuple(map(number, ids[:m])) for ids, m in zip(done.tolist(), final.tolist(), strict=True)]

    def _long(self, word: bytes) -> tuple[int, ...]:
        """One long word, by a heap of ranks over linked parts."""
        ids = self.byte_id[np.frombuffer(word, np.uint8)].tolist()
        n = len(ids)
        nxt, prv = list(range(1, n + 1)), list(range(-1, n - 1))
        heap: list[tuple[int, int, int, int]] = []

        def offer(i: int) -> None:
            if 0 <= i and nxt[i] < n and (rank := self.rank_of.get(ids[i] << 32 | ids[nxt[i]])) is not None:
                heapq.heappush(heap, (rank, i, ids[i], ids[nxt[i]]))

        for i in range(n):
            offer(i)
        while heap:
            rank, i, a, b = heapq.heappop(heap)
            if ids[i] != a or nxt[i] >= n or ids[j := nxt[i]] != b:
                continue  # one of the two has been merged meanwhile
            ids[i], ids[j], nxt[i] = int(self.made[rank]), -1, nxt[j]
            if nxt[i] < n:
                prv[nxt[i]] = i
            offer(prv[i])
            offer(i)
        return tuple(x for x in ids if x >= 0)

    def learn(self, words: set[str]) -> dict[str, tuple[int, ...]]:
        """Parts of new words."""
        found: dict[str, tuple[int, ...]] = {}
        names = list(words)
        raw = list(map(str.encode, names))
        sizes = np.fromiter(map(len, raw), np.int64, len(raw))
        low = 0
        for width in (4, 6, 8, 10, 12, 16, 24, 32, WIDE):
            for at in np.array_split(own := np.flatnonzero((sizes > low) & (sizes <= width)), len(own) * width // 262_144 + 1):
                if len(at):
                    found.update(zip(map(names.__getitem__, at.tolist()), self._many([raw[k] for k in at.tolist()], width), strict=True))
            low = width
        for k in np.flatnonzero(sizes > WIDE).tolist():
            found[names[k]] = self._long(raw[k])
        return found

    def encode_all(self, texts: list[str]) -> list[list[int]]:
        """The ids of each text."""
        if len(self.cache) > self.cache_words:  # words seen since the last turn stay, older ones go
            self.cache, self.older = {}, self.cache
        split, known = [self._pieces(t) for t in texts], self.cache
        found = [list(map(known.get, words)) for words in split]
        new = {w for words, parts in zip(split, found, strict=True) if None in parts for w, x in zip(words, parts, strict=True) if x is None}
        if new:
            if self.older:
                known.update((w, x) for w in new if (x := self.older.get(w)) is not None)
            known.update((w, (self.special[w],)) for w in new.intersection(self.special))
            known.update(self.learn(new.difference(known) if self.older else new.difference(self.special)))
            found = [list(map(known.__getitem__, words)) if None in parts else parts for words, parts in zip(split, found, strict=True)]
        return [list(chain.from_iterable(parts)) for parts in found]

    def _plain(self, text: str) -> list[str]:
        try:
            text.encode("latin-1")
        except UnicodeEncodeError:
            return self.any_words(text)
        return self.latin_words(text)

    def _pieces(self, text: str) -> list[str]:
        if self.cut_special is None or not any(s in text for s in self.special):
            return self._plain(text)
        return list(chain.from_iterable([p] if p in self.special else self._plain(p) for p in self.cut_special.split(text) if p))

    def decode(self, ids: list[int]) -> str:
        """The text of ids, special strings included; bytes that aren't UTF-8 become U+FFFD."""
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")


@functools.lru_cache(maxsize=2)
def vocabulary(path: str) -> ByteBpe:
    """Kept for the life of a worker process."""
    return ByteBpe(path)


def encode(docs: DataFrame, path: str, text: str = "text", id_col: str = "doc_id", digests: bool = False) -> DataFrame:
    """Token ids of every whole text: ``id_col, n_tokens, ids`` (array<int>), or with ``digests`` the hashes of ids and decoded text in place of ids.

    No shuffle. A null text is empty: no ids. Repeated rows stay repeated; other columns play no part, whatever their names. A null id stays null.
    """
    fields = "n_tokens bigint, ids_sha256 string, decoded_sha256 string" if digests else "n_tokens bigint, ids array<int>"
    sha = lambda b: hashlib.sha256(b).hexdigest()

    def make():
        bpe = vocabulary(path)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            ids = bpe.encode_all([t or "" for t in batch.column(1).to_pylist()])
            counts = pa.array(map(len, ids), pa.int64())
            if digests:
                a = pa.array([sha(",".join(map(bpe.text_of.__getitem__, x)).encode()) for x in ids], pa.string())
                b = pa.array([sha(bpe.decode(x).encode()) for x in ids], pa.string())
                return pa.RecordBatch.from_arrays([batch.column(0), counts, a, b], ["id", "n_tokens", "ids_sha256", "decoded_sha256"])
            return pa.RecordBatch.from_arrays([batch.column(0), counts, pa.array(ids, pa.list_(pa.int32()))], ["id", "n_tokens", "ids"])

        return each

    rows = docs.select(docs[id_col].cast("bigint").alias("id"), docs[text].alias("text"))
    return map_batches(rows, make, f"id bigint, {fields}").withColumnRenamed("id", id_col)


def decode(tokens: DataFrame, path: str, ids: str = "ids", id_col: str = "doc_id") -> DataFrame:
    """``id_col, text`` from arrays of ids; a null array gives a null text."""

    def make():
        bpe = vocabulary(path)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            texts = [None if x is None else bpe.decode(x) for x in batch.column(1).to_pylist()]
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["id", "text"])

        return each

    return map_batches(tokens.select(tokens[id_col].cast("bigint").alias("id"), tokens[ids].alias("ids")), make, "id bigint, text string").withColumnRenamed("id", id_col)
