"""Matrices as text in the coordinate exchange format: a comment, a line of sizes, then ``row column value`` from 1."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: Fixed value: the format's first line.
BANNER = "%%MatrixMarket matrix coordinate real general"


def write_entries(a: DataFrame, path: str, n_rows: int | None = None, n_cols: int | None = None) -> tuple[int, int, int]:
    """Writes entries (i, j, v) from 0 in parallel under ``path``, and gives rows, columns, entries.

    The parts of ``0-header`` and ``1-entries``, joined in the order of their names, are one file of the format. Sizes that aren't given are the largest
    indices, and are counted while writing. Null cells are errors of the caller and are refused by the write.
    """
    seen = Observation()
    cells = a.select(F.col("i").cast("bigint").alias("i"), F.col("j").cast("bigint").alias("j"), F.col("v").cast("double").alias("v"))
    counted = cells.observe(seen, F.count("*").alias("n"), F.coalesce(F.max("i") + 1, F.lit(0)).alias("rows"), F.coalesce(F.max("j") + 1, F.lit(0)).alias("cols"))
    line = F.concat_ws(" ", F.col("i") + 1, F.col("j") + 1, "v")
    whole = F.when(F.col("i").isNull() | F.col("j").isNull() | F.col("v").isNull(), F.raise_error(F.lit("an entry holds a null")).cast("string")).otherwise(line)
    counted.select(whole.alias("value")).write.mode("overwrite").text(f"{path}/1-entries")
    got = seen.get
    rows, cols = n_rows if n_rows is not None else got["rows"], n_cols if n_cols is not None else got["cols"]
    if got["rows"] > rows or got["cols"] > cols:
        raise ValueError(f"an entry lies outside {rows} x {cols}")
    header = a.sparkSession.createDataFrame([(f"{BANNER}\n{rows} {cols} {got['n']}",)], "value string")
    header.coalesce(1).write.mode("overwrite").text(f"{path}/0-header")
    return rows, cols, got["n"]


def read_entries(spark: SparkSession, path: str) -> DataFrame:
    """Entries (i, j, v) from 0 of what ``write_entries`` wrote."""
    lines = spark.read.csv(f"{path}/1-entries", sep=" ", comment="%", schema="i BIGINT, j BIGINT, v DOUBLE", mode="FAILFAST")
    return lines.select((F.col("i") - 1).alias("i"), (F.col("j") - 1).alias("j"), "v")


def read_sizes(spark: SparkSession, path: str) -> tuple[int, int, int]:
    """Rows, columns and entries that the header names."""
    line = spark.read.text(f"{path}/0-header").filter(~F.col("value").startswith("%")).first()["value"]
    rows, cols, n = map(int, line.split())
    return rows, cols, n
