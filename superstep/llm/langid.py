"""Language identification by rank-order profiles of character n-grams.

A profile is the list of a text's most frequent n-grams (one to three characters, letters lower-cased, everything else a
single blank), most frequent first. A document goes to the language whose profile is least out of place: the sum, over the
document's own profile, of how far each n-gram stands from its place there (``SIZE`` where it has none).
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from superstep.llm.common import letter_classes, map_batches

#: N-grams in a profile, of a language and of a document.
SIZE = 300
#: Documents of each language that profiles are learned from, about: the bound of the training sample.
PER_LANGUAGE = 400
UNDETERMINED = "und"
_BITS = np.int64(21)


def ngram_counts(text: str, chunk: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """Codes and counts of a whole text's n-grams, codes ascending. Memory stays bounded: long texts are counted by chunks."""
    codes = letter_classes()[np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)]
    blank = codes == 1
    keep = ~blank
    keep[1:] |= ~blank[:-1]  # one blank after each run of letters
    letters = np.concatenate([[1], codes[keep], [1]])
    if len(letters) > 2 and letters[-2] == 1:
        letters = letters[:-1]
    found: list[tuple[np.ndarray, np.ndarray]] = []
    for at in range(0, len(letters), chunk):
        a = letters[at : at + chunk + 2]
        two = a[:-1] << _BITS | a[1:]
        own = min(chunk, len(a))  # n-grams that start in this chunk
        three = two[:-1] << _BITS | a[2:]
        one = a[:own]
        found.append(np.unique(np.concatenate([one[one > 1], two[:own], three[:own]]), return_counts=True))
    if len(found) == 1:
        return found[0]
    codes, place = np.unique(np.concatenate([c for c, _ in found]), return_inverse=True)
    return codes, np.bincount(place, np.concatenate([n for _, n in found])).astype(np.int64)


def profile(codes: np.ndarray, counts: np.ndarray, size: int = SIZE) -> np.ndarray:
    """The most frequent codes, most frequent first, ties to the smaller code."""
    if len(codes) > 4 * size:
        few = counts >= np.partition(counts, len(counts) - size)[len(counts) - size]
        codes, counts = codes[few], counts[few]
    return codes[np.argsort(-counts, kind="stable")[:size]]


def learn(docs: DataFrame, text: str = "text", lang: str = "lang", id_col: str = "doc_id", per_language: int = PER_LANGUAGE, size: int = SIZE) -> dict[str, list[int]]:
    """A profile for each value of ``lang``, from about ``per_language`` of its documents, chosen by a hash of the id.

    Rows with a null text or language teach nothing; copies of a text count once. The result is bounded: ``size`` codes a language.
    """
    rows = docs.select(docs[id_col].cast("string").alias("id"), docs[text].alias("text"), docs[lang].alias("lang")).filter("text IS NOT NULL AND lang IS NOT NULL")
    shares = {r["lang"]: min(1 << 30, per_language * (1 << 30) // r["n"] + 1) for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not shares:
        return {}
    most = F.element_at(F.create_map(*(F.lit(x) for pair in shares.items() for x in pair)), F.col("lang"))
    sample = rows.filter(F.pmod(F.xxhash64("id"), F.lit(1 << 30)) < most).dropDuplicates(["lang", "text"])

    def make():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            langs, out = batch.column(1).to_pylist(), []
            for t, name in zip(batch.column(0).to_pylist(), langs, strict=True):
                codes, counts = ngram_counts(t)
                out.append(pa.RecordBatch.from_arrays([pa.array([name] * len(codes), pa.string()), pa.array(codes, pa.int64()), pa.array(counts, pa.int64())], ["lang", "code", "n"]))
            whole = pa.Table.from_batches(out, pa.schema([("lang", pa.string()), ("code", pa.int64()), ("n", pa.int64())])).group_by(["lang", "code"]).aggregate([("n", "sum")])
            return pa.RecordBatch.from_arrays([whole["lang"].combine_chunks(), whole["code"].combine_chunks(), whole["n_sum"].combine_chunks()], ["lang", "code", "n"])

        return each

    counts = map_batches(sample.select("text", "lang"), make, "lang string, code bigint, n bigint").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "code"))
    found: dict[str, list[tuple[int, int]]] = {}
    for r in counts.withColumn("place", place).filter(F.col("place") <= size).collect():
        found.setdefault(r["lang"], []).append((r["place"], r["code"]))
    return {name: [c for _, c in sorted(x)] for name, x in sorted(found.items())}


class Places:
    """All profiles as one table: for each known code its place in every language."""

    def __init__(self, profiles: dict[str, list[int]], size: int = SIZE):
        self.names, self.size = sorted(profiles), size
        self.codes = np.unique(np.array([c for p in profiles.values() for c in p], np.int64))
        self.place = np.full((len(self.codes) + 1, len(self.names)), -1, np.int64)
        for k, name in enumerate(self.names):
            self.place[np.searchsorted(self.codes, np.array(profiles[name], np.int64)), k] = np.arange(len(profiles[name]))

    def judge(self, text: str | None) -> tuple[str, float]:
        """The language least out of place (ties: the first by name) and how little it is: 1 for equal profiles, 0 for nothing in common."""
        if not text or not self.names:
            return UNDETERMINED, 0.0
        codes, counts = ngram_counts(text)
        own = profile(codes, counts, self.size)
        if not ((codes > 1) & (codes < 1 << 21)).any():  # no letter
            return UNDETERMINED, 0.0
        at = np.searchsorted(self.codes, own)
        at[(at == len(self.codes)) | (self.codes[np.minimum(at, len(self.codes) - 1)] != own)] = len(self.codes)
        place = self.place[at]
        away = np.where(place < 0, self.size, np.abs(place - np.arange(len(own))[:, None])).sum(0)
        best = int(away.argmin())
        return self.names[best], float(1 - away[best] / (self.size * len(own)))


def identify(docs: DataFrame, profiles: dict[str, list[int]], text: str = "text", keep: Iterable[str] = ("doc_id",), size: int = SIZE) -> DataFrame:
    """``keep`` columns, ``lang_pred``, ``score`` for every row, from its whole text alone.

    ``und`` with score 0 for a null text or one without a letter, and for every row if there is no profile. Repeated rows stay
    repeated. Other columns play no part, whatever their names.
    """
    kept = [docs[c] for c in keep]
    schema = docs.select(*kept).schema
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema)

    def make():
        places = Places(profiles, size)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [places.judge(t) for t in batch.column(batch.num_columns - 1).to_pylist()]
            return pa.RecordBatch.from_arrays(
                [*batch.columns[:-1], pa.array([x for x, _ in found], pa.string()), pa.array([x for _, x in found], pa.float64())], [*batch.schema.names[:-1], "lang_pred", "score"]
            )

        return each

    return map_batches(docs.select(*kept, docs[text].alias("__text")), make, f"{fields}, lang_pred string, score double")
