"""Cutting the lineage of iterated DataFrames so that a lost executor costs a re-read, not a re-run; and plans that stay as they are over the rounds of a loop."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Rows of the larger table that one task of a loop works on, about.
ROWS_A_PART = 250_000


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder: what the session names in ``spark.checkpoint.dir``; a temporary one only where none is named (single-machine tests)."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir", None)
    if named:
        if not sc._jsc.sc().getCheckpointDir().isDefined():
            sc.setCheckpointDir(named)
        return named
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="superstep-"))
    return sc._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """Compute ``df`` once into the shared checkpoint folder and go on from there.

    Reliable (never local): every executor can read the files. They stay until the application ends, or ``forget`` removes them.
    """
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def forget(df: DataFrame | None) -> None:
    """Remove the files of a cut table that nothing reads any more."""
    if df is None:
        return
    plan = df._jdf.queryExecution().analyzed()
    if plan.getClass().getSimpleName() != "LogicalRDD":
        raise ValueError("not a cut table")
    file = plan.rdd().getCheckpointFile()
    if file.isDefined():
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(file.get())
        path.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[str]:
    """A folder of its own in the checkpoint folder, which is removed at the end."""
    top = f"{shared_dir(spark)}/scratch-{uuid.uuid4().hex}"
    try:
        yield top
    finally:
        path = spark._jvm.org.apache.hadoop.fs.Path(top)
        path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


def parts_for(spark: SparkSession, rows: int) -> int:
    """Partitions for a loop over so many rows: one for each ``ROWS_A_PART``, but no fewer than the cores from a tenth of that a core on."""
    return max(1, -(-rows // ROWS_A_PART), min(spark.sparkContext.defaultParallelism, -(-10 * rows // ROWS_A_PART)))


@contextmanager
def steady(spark: SparkSession, parts: int) -> Iterator[None]:
    """Inside, plans are kept as they are written: tables that were placed by a key in ``parts`` partitions keep their places, so joins on that key move nothing.

    Adaptive planning would forget the places of a cut table, and a broadcast would send the state through the driver each round. Settings are put back at the end.
    """
    wanted = {"spark.sql.adaptive.enabled": "false", "spark.sql.shuffle.partitions": str(parts), "spark.sql.autoBroadcastJoinThreshold": "-1"}
    before = {k: spark.conf.get(k) for k in wanted}
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def placed(df: DataFrame, parts: int, key: str) -> DataFrame:
    """``df`` cut, dealt out by ``key`` and ordered by it inside; for use inside ``steady``."""
    return cut(df.repartition(parts, key).sortWithinPartitions(key))


def shuffled_rows(df: DataFrame) -> int:
    """Rows that the exchanges of a plan have written, after it ran without adaptive planning."""

    def walk(node) -> int:
        own = 0
        if "ShuffleExchange" in node.getClass().getSimpleName() and (m := node.metrics().get("shuffleRecordsWritten")).isDefined():
            own = m.get().value()
        kids = node.children()
        return own + sum(walk(kids.apply(k)) for k in range(kids.size()))

    return walk(df._jdf.queryExecution().executedPlan())
