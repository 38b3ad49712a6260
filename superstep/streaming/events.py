"""Streams over the events table: windows, succession edges and components kept up to date by micro-batches."""

from __future__ import annotations

import gc
import uuid
from collections.abc import Callable, Iterable

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import LongType, StructField, StructType

from superstep.matrix import dense
from superstep.operators.contract import star_components
from superstep.plans.lineage import cut, shared_dir
from superstep.sources import tables


def read(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = tables.load(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").option("maxFilesPerTrigger", 1).parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def _top(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"


def _run(stream: DataFrame, mode: str, top: str) -> int:
    """All there is to read, in micro-batches; gives how many rows were dropped as late (of the last 100 batches, which is what a query remembers).

    A batch is written under its number, so one that runs again replaces itself.
    """

    def put(batch: DataFrame, k: int) -> None:
        batch.write.mode("overwrite").parquet(f"{top}/out/batch={k}")

    q = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{top}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return sum(op["numRowsDroppedByWatermark"] for p in q.recentProgress for op in p["stateOperators"])


def _sink(stream: DataFrame, mode: str) -> DataFrame:
    """What the stream gave: in complete mode its last batch, else all of them."""
    spark, top = stream.sparkSession, _top(stream.sparkSession)
    _run(stream, mode, top)
    return _result(spark, top, mode, stream)


def _result(spark: SparkSession, top: str, mode: str, stream: DataFrame) -> DataFrame:
    try:
        out = spark.read.schema(StructType([*stream.schema.fields, StructField("batch", LongType())])).parquet(f"{top}/out")
    except AnalysisException:  # no batch ever ran: the source was empty
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        out = out.filter(F.col("batch") == F.lit(out.agg(F.max("batch")).first()[0]))
    return out.drop("batch")


def _in_turns(parts: list[DataFrame], make: Callable[[DataFrame], DataFrame], mode: str) -> DataFrame:
    """The parts arrive one after the other at one stream, which goes on from its checkpoint."""
    return _in_turns_counted(parts, make, mode)[0]


def _in_turns_counted(parts: list[DataFrame], make: Callable[[DataFrame], DataFrame], mode: str) -> tuple[DataFrame, int]:
    """As ``_in_turns``, and the number of rows dropped as late."""
    spark, top, dropped = parts[0].sparkSession, _top(parts[0].sparkSession), 0
    for k, part in enumerate(parts):
        part.write.parquet(f"{top}/in/turn={k}")
        stream = make(spark.readStream.schema(part.schema).parquet(f"{top}/in/turn=*"))
        dropped += _run(stream, mode, top)
    return _result(spark, top, mode, stream), dropped


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user and hour, complete mode."""
    counts = read(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour"), "user_id").agg(F.count("*").alias("n"))
    return _sink(counts, "complete").select(F.unix_timestamp("window.start").alias("start_s"), "user_id", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each type in hours that start every 15 minutes, complete mode."""
    counts = read(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour", "15 minutes"), "event_type").agg(F.count("*").alias("n"))
    return _sink(counts, "complete").select(F.unix_timestamp("window.start").alias("start_s"), "event_type", "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of a user (gap 30 minutes) that the watermark has closed, append mode."""
    counts = read(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return _sink(counts, "append").select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n")


def _batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _late_turns(spark: SparkSession, sf_dir: str) -> list[DataFrame]:
    """Events in three turns; the last is a tenth of the first third of the time."""
    ev = _batch(spark, sf_dir)
    s = F.unix_micros("ts")
    span = ev.agg(F.min(s).alias("a"), F.max(s).alias("b")).first()
    third, half = ((span["a"] or 0) + ((span["b"] or 0) - (span["a"] or 0)) / k for k in (3, 2))
    is_late = (F.col("event_id") % 10 == 0) & (s < third)
    return [ev.filter(~is_late & (s < half)), ev.filter(~is_late & (s >= half)), ev.filter(is_late)]


def late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hourly counts in append mode, when a tenth of the first third of the time arrives after all the rest: it is older than the watermark and is dropped."""
    count = lambda e: e.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour"), "user_id").agg(F.count("*").alias("n"))
    out = _in_turns(_late_turns(spark, sf_dir), count, "append")
    return out.select(F.unix_timestamp("window.start").alias("start_s"), "user_id", "n")


def late_dropped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row ``dropped``: how many events came too late. Counted before any fold, so it is events, not groups."""
    once = lambda e: e.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])
    _, dropped = _in_turns_counted(_late_turns(spark, sf_dir), once, "append")
    return spark.createDataFrame([(dropped,)], "dropped bigint")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events that arrive twice, once each."""
    ev = _batch(spark, sf_dir).select("event_id", "user_id", "event_type", "ts")
    return _in_turns([ev, ev], lambda e: e.withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"]), "append").drop("ts")


def with_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event with its user's segment: a stream joined with a table."""
    users = tables.load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return _sink(read(spark, sf_dir).join(users, "user_id").select("event_id", "segment"), "append")


def views_to_purchases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views with purchases of the user in the six hours after: two streams joined, each side's state bounded by the watermarks."""
    side = lambda kind, key, at: read(spark, sf_dir).filter(F.col("event_type") == kind).select(F.col("event_id").alias(key), F.col("user_id").alias(f"{key}_user"), F.col("ts").alias(at)).withWatermark(at, "1 hour")
    a, b = side("view", "view_id", "seen"), side("purchase", "purchase_id", "bought")
    return _sink(a.join(b, F.expr("view_id_user = purchase_id_user AND bought > seen AND bought <= seen + INTERVAL 6 HOURS")).select("view_id", "purchase_id"), "append")


def successions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event and the user's next one. The state is a user's last event; the events arrive in two turns.

    A turn's events of one user are ordered in memory, so a trigger's size bounds the task.
    """
    ev = _batch(spark, sf_dir).select("event_id", "user_id", "ts")
    span = ev.agg(F.min("ts").alias("a"), F.max("ts").alias("b")).select((F.unix_micros("a") + (F.unix_micros("b") - F.unix_micros("a")) / 2).alias("half")).first()["half"] or 0

    def step(key, frames: Iterable[pd.DataFrame], state: GroupState):
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        ids = [*([state.get[0]] if state.exists else []), *map(int, rows["event_id"])]
        state.update((ids[-1],))
        yield pd.DataFrame({"src": ids[:-1], "dst": ids[1:]}, dtype="int64")

    first = F.unix_micros("ts") < span
    make = lambda e: e.groupBy("user_id").applyInPandasWithState(step, "src bigint, dst bigint", "last bigint", "append", GroupStateTimeout.NoTimeout)
    return _in_turns([ev.filter(first), ev.filter(~first)], make, "append")


def merge_product(state: tuple[DataFrame, DataFrame] | None, delta: DataFrame, keep: Callable[[DataFrame], DataFrame] = cut) -> tuple[DataFrame, DataFrame]:
    """A and the product of A with its transpose after entries are added to A: only products that the new entries take part in are made, and entries move rather than products. ``keep``: what is done to the results; nothing, where they are written anyway."""
    a, c = dense.grow_gram(state, delta.select("i", "j", "v"), cut)
    return keep(a), keep(c)


def merge_components(labels: DataFrame | None, edges: DataFrame) -> DataFrame:
    """``id, component`` (smallest id) after a batch of edges: batch edges are contracted together with the stored labels they touch, nothing else moves."""
    if labels is None:
        return cut(star_components(edges))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    touched = labels.join(ends, "id").select(F.col("id").alias("src"), F.col("component").alias("dst"))
    new = cut(star_components(edges.select("src", "dst").unionByName(touched)))
    renamed = new.select(F.col("id").alias("component"), F.col("component").alias("to"))
    kept = labels.join(renamed, "component", "left").select("id", F.coalesce("to", "component").alias("component"))
    return cut(kept.unionByName(new.join(kept, "id", "left_anti")).distinct())


class Folded:
    """Tables kept up to date by a running stream: each micro-batch is merged into the version that the one before it left.

    Version ``k`` lies in the shared folder under its number, so a batch that runs again after a failure reads the same predecessor and replaces its own
    result. Two versions are kept; older ones go.
    """

    def __init__(self, spark: SparkSession, merge: Callable[[tuple[DataFrame, ...] | None, DataFrame], tuple[DataFrame, ...]], top: str | None = None):
        self.spark, self.merge, self.top = spark, merge, top or _top(spark)

    def _version(self, k: int) -> tuple[DataFrame, ...] | None:
        try:
            parts = int(self.spark.read.schema("parts int").json(f"{self.top}/version={k}/done").first()["parts"])
        except (AnalysisException, TypeError):  # no such version
            return None
        return tuple(self.spark.read.parquet(f"{self.top}/version={k}/{n}") for n in range(parts))

    def put(self, batch: DataFrame, k: int) -> None:
        before = self._version(k - 1) if k else None
        if k and before is None:
            raise ValueError(f"version {k - 1} is gone from {self.top}")
        tables = self.merge(before, batch)
        for n, table in enumerate(tables):
            table.write.mode("overwrite").parquet(f"{self.top}/version={k}/{n}")
        self.spark.createDataFrame([(len(tables),)], "parts int").coalesce(1).write.mode("overwrite").json(f"{self.top}/version={k}/done")  # last: a version without it doesn't count
        if k > 1:
            old = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.top}/version={k - 2}")
            old.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(old, True)
        del before, tables, table
        gc.collect()
        self.spark._jvm.System.gc()  # what the batch shuffled and cut lies on disk until Spark sees that nothing refers to it

    def start(self, stream: DataFrame, **trigger):
        """A running query; ``trigger`` as in ``writeStream.trigger``."""
        writer = stream.writeStream.foreachBatch(lambda batch, k: self.put(batch, k)).option("checkpointLocation", f"{self.top}/state")
        return (writer.trigger(**trigger) if trigger else writer).start()

    def tables(self) -> tuple[DataFrame, ...] | None:
        """The newest version; None before the first batch."""
        done = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.top}/version=*/done/_SUCCESS")
        found = done.getFileSystem(self.spark._jsc.hadoopConfiguration()).globStatus(done) or []
        numbers = [int(str(f.getPath().getParent().getParent().getName()).split("=")[1]) for f in found]
        return self._version(max(numbers)) if numbers else None


def component_fold(spark: SparkSession, top: str | None = None) -> Folded:
    """Components (smallest id) of all edges (src, dst) that a stream ever brought."""
    return Folded(spark, lambda old, edges: (merge_components(old and old[0], edges),), top)


def product_fold(spark: SparkSession, top: str | None = None) -> Folded:
    """A and its product with its transpose, of all entries (i, j, v) that a stream ever brought."""
    return Folded(spark, lambda old, delta: merge_product(old, delta, keep=lambda df: df), top)  # each version is written once, not cut as well


def fold_in_turns(fold: Folded, parts: list[DataFrame]) -> tuple[DataFrame, ...]:
    """The parts arrive one after the other at one stream, a micro-batch each."""
    for k, part in enumerate(parts):
        part.write.parquet(f"{fold.top}/in/turn={k}")
        fold.start(fold.spark.readStream.schema(part.schema).parquet(f"{fold.top}/in/turn=*"), availableNow=True).awaitTermination()
    return fold.tables()
