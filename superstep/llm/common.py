"""What the operators of this subpackage share."""

from __future__ import annotations

import functools
import sys
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word, as every contract of this subpackage means it: a run of anything but ASCII white space.
WORD = "[^\\x20\\x09-\\x0D]+"
SPACES = "[\\x20\\x09-\\x0D]+"


def words_of(text: Column) -> Column:
    """The array of a text's words, native; empty for null."""
    bare = F.btrim(F.coalesce(text, F.lit("")), F.lit(" \t\n\x0b\x0c\r"))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, SPACES))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def remainder_is(id_col: Column, modulus: int, value: int) -> Column:
    """Whether crc32 of the id's text leaves ``value``; false for a null id."""
    return F.coalesce(F.crc32(id_col.cast("string")) % modulus == value, F.lit(False))


def map_batches(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch]], schema: str, rows: int = 256) -> DataFrame:
    """Apply ``make()`` (called once a task) to slices of at most ``rows`` rows.

    Narrow, so a lost task is simply run again; memory holds one Arrow batch and one slice of results.
    """

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        each = make()
        for batch in batches:
            for at in range(0, batch.num_rows, rows):
                yield each(batch.slice(at, rows))

    return df.mapInArrow(run, schema)


@functools.lru_cache(maxsize=1)
def letter_classes() -> np.ndarray:
    """For each code point, its letter's number (lower-cased where that is one code point), or 1 for a blank."""
    table = np.ones(sys.maxunicode + 1, np.int64)
    for cp in range(sys.maxunicode + 1):
        if (c := chr(cp)).isalpha():
            low = c.lower()
            table[cp] = (ord(low) if len(low) == 1 else cp) + 2
    return table
