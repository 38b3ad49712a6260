"""Graphs and matrices derived from the given tables; every derivation is lazy and reads only its columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edge_list(spark: SparkSession, path: str, sep: str = "\t", weighted: bool = False) -> DataFrame:
    """Edges from delimited text; lines that start with # are comments."""
    return spark.read.csv(path, sep=sep, comment="#", schema="src BIGINT, dst BIGINT" + (", w DOUBLE" if weighted else ""))


def pair_basket(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Undirected part pairs: orders of exactly two lines."""
    per_order = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n"), F.min("l_partkey").alias("src"), F.max("l_partkey").alias("dst"))
    return per_order.filter("n = 2 AND src <> dst").select("src", "dst").distinct()


def basket_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Directed: first line's part to the second's, in orders of two lines; loops stay."""
    place = F.struct("l_linenumber", "l_partkey", "l_suppkey")
    per_order = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n"), F.min_by("l_partkey", place).alias("src"), F.max_by("l_partkey", place).alias("dst"))
    return per_order.filter("n = 2").select("src", "dst").distinct()


def succession(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event's user and type and the next event's, over the whole stream.

    Order is found inside hours, and hours are stitched by one row each: no task sorts the stream.
    """
    ev = load(spark, sf_dir, "events").select(F.col("ts").cast("timestamp").alias("ts"), "event_id", "user_id", "event_type").withColumn("hour", F.date_trunc("hour", "ts"))
    inside = Window.partitionBy("hour").orderBy("ts", "event_id")
    item = F.struct("user_id", "event_type")
    rows = ev.withColumn("next", F.lead(item).over(inside))
    firsts = ev.groupBy("hour").agg(F.min_by(item, F.struct("ts", "event_id")).alias("first"))
    stitched = firsts.select("hour", F.lead("first").over(Window.orderBy("hour")).alias("after"))  # a row for each hour
    rows = rows.join(F.broadcast(stitched), "hour").withColumn("next", F.coalesce("next", "after")).filter("next IS NOT NULL")
    return rows.select(F.col("user_id").alias("src"), F.col("next.user_id").alias("dst"), F.col("event_type").alias("src_type"), F.col("next.event_type").alias("dst_type"))


def user_succession(spark: SparkSession, sf_dir: str) -> DataFrame:
    return succession(spark, sf_dir).filter("src <> dst").select("src", "dst").distinct()


def purchase_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    return succession(spark, sf_dir).filter("src <> dst AND src_type = 'purchase' AND dst_type = 'error'").select("src", "dst").distinct()


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nation to nation, weighted by quantity."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    customers = load(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("bigint").alias("src"))
    suppliers = load(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("bigint").alias("dst"))
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    joined = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).join(customers, F.col("o_custkey") == F.col("c_custkey")).join(suppliers, F.col("l_suppkey") == F.col("s_suppkey"))
    return joined.groupBy("src", "dst").agg(F.sum("l_quantity").cast("double").alias("w"))


def event_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return event_chain_of(load(spark, sf_dir, "events"))


def event_chain_of(events: DataFrame) -> DataFrame:
    ev = events.select("event_id", "user_id", "ts")
    step = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return ev.select(F.col("event_id").alias("src"), step.alias("dst")).filter("dst IS NOT NULL")


def geo_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    kind = lambda c, k: F.col(c).cast("bigint") + F.lit(k * 10**12)
    part = lambda name, child, parent, k, up: load(spark, sf_dir, name).select(kind(child, k).alias("src"), kind(parent, up).alias("dst"))
    return part("nation", "n_nationkey", "n_regionkey", 1, 0).unionAll(part("customer", "c_custkey", "c_nationkey", 2, 1)).unionAll(part("supplier", "s_suppkey", "s_nationkey", 3, 1))


def lollipop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pairs of nations, and a stick of one user's events at the last of them; the largest id is at the far end."""
    n = load(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("bigint").alias("id"))
    candy = n.select(F.col("id").alias("src")).join(n.select(F.col("id").alias("dst")), F.col("src") < F.col("dst"))
    far = lambda c: (F.col(c) + 10**12).alias(c)
    stick = load(spark, sf_dir, "events").filter("user_id = 0")
    steps = event_chain_of(stick).select(far("src"), far("dst"))
    start = stick.agg(F.min_by("event_id", F.struct("ts", "event_id")).alias("dst")).filter("dst IS NOT NULL").select(F.lit(24).cast("bigint").alias("src"), far("dst"))
    return candy.unionByName(steps).unionByName(start)


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = load(spark, sf_dir, "pages").select(F.col("page_id"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href"))
    return found.select(F.concat(F.lit("p:"), "page_id").alias("src"), F.concat(F.lit("h:"), "href").alias("dst")).distinct()


def type_hubs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each type of event is a hub, with an edge to each of its events."""
    ev = load(spark, sf_dir, "events").select("event_id", "event_type")
    hubs = ev.groupBy("event_type").agg((-1 - F.min("event_id")).alias("src"))
    return ev.join(hubs, "event_type").select("src", F.col("event_id").alias("dst"))


def doc_token(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document to each of its distinct tokens; a few tokens are in a great part of the documents."""
    words = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "[ \\t\\r\\n]+")).alias("t")).filter("t <> ''")
    return words.select(F.concat(F.lit("d:"), "doc_id").alias("src"), F.concat(F.lit("t:"), "t").alias("dst")).distinct()


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``src, ts``: each document's distinct tokens. They are made distinct inside rows; documents move only if an id is there twice."""
    docs = load(spark, sf_dir, "documents").select("doc_id", F.array_distinct(F.array_remove(F.split("text", "[ \\t\\r\\n]+"), "")).alias("ts"))
    if docs.groupBy("doc_id").count().filter("count > 1").limit(1).count():
        docs = docs.groupBy("doc_id").agg(F.array_distinct(F.flatten(F.collect_list("ts"))).alias("ts"))
    return docs.select(F.concat(F.lit("d:"), "doc_id").alias("src"), "ts")


def word_edges(words: DataFrame) -> DataFrame:
    """The edges of ``doc_token`` from ``doc_words``, with each document's number of them, ``src_n``."""
    each = words.select("src", F.size("ts").cast("bigint").alias("src_n"), F.explode("ts").alias("t"))
    return each.select("src", F.concat(F.lit("t:"), "t").alias("dst"), "src_n")


def supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Supplier by part, quantity: entries (i, j, v)."""
    return load(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("i"), F.col("l_partkey").alias("j")).agg(F.sum("l_quantity").cast("double").alias("v"))


def supply_sizes(spark: SparkSession, sf_dir: str) -> tuple[int, int]:
    """Rows and columns of ``supply``."""
    top = load(spark, sf_dir, "lineitem").agg(F.max("l_suppkey").alias("i"), F.max("l_partkey").alias("j")).first()
    return tuple(0 if x is None else x + 1 for x in top)


def embedding_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("i"), F.col("embedding").cast("array<double>").alias("row"))


#: The same derivations in DuckDB's SQL.
SQL = {
    "pair_basket": "SELECT DISTINCT min(l_partkey) AS src, max(l_partkey) AS dst FROM lineitem GROUP BY l_orderkey HAVING count(*) = 2 AND min(l_partkey) <> max(l_partkey)",
    "basket_flow": "SELECT DISTINCT arg_min(l_partkey, (l_linenumber, l_partkey, l_suppkey)) AS src, arg_max(l_partkey, (l_linenumber, l_partkey, l_suppkey)) AS dst FROM lineitem GROUP BY l_orderkey HAVING count(*) = 2",
    "user_succession": "SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE src <> dst",
    "purchase_error": "SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst, event_type AS a, lead(event_type) OVER (ORDER BY ts, event_id) AS b FROM events) WHERE src <> dst AND a = 'purchase' AND b = 'error'",
    "trade": "SELECT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst, sum(l_quantity)::DOUBLE AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL",
    "page_links": "SELECT DISTINCT 'p:' || page_id AS src, 'h:' || href AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)",
    "supply": "SELECT l_suppkey AS i, l_partkey AS j, sum(l_quantity)::DOUBLE AS v FROM lineitem GROUP BY ALL",
}
