"""Queries of this subpackage, one an operator, each over its whole table; and their SQL where it can say the same."""

from __future__ import annotations

import os
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from superstep.llm import bpe, knn, langid, licences, mixing, pii, quality, simhash, toxicity, urls
from superstep.llm.common import remainder_is, table
from superstep.plans.lineage import cut

RULES = [("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/")]


def vocabulary_path() -> str:
    """Where the public vocabulary lies; a folder can be named in PUBLIC_TOKENIZERS."""
    if folder := os.environ.get("PUBLIC_TOKENIZERS"):
        return os.path.join(folder, "byte_bpe_50k.json")
    from superstep import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_topk_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return knn.top_k(vectors, F.col("vec_id") % 50 == 0)


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    docs = docs.select("doc_id", "text", "lang", remainder_is(docs["doc_id"], 4, 2).alias("held_out"))
    profiles = langid.learn(docs.filter("NOT held_out"))
    return langid.identify(docs, profiles, keep=("doc_id", "held_out"))


def op3_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as files: each source is a tree with directories of 256 and of 16 ids; an id divisible by 16 stands for its directory's licence file."""
    docs = table(spark, sf_dir, "documents")
    path = F.concat_ws("/", F.coalesce("source", F.lit("unknown")), F.floor(F.col("doc_id") / 256), F.floor(F.col("doc_id") / 16), F.col("doc_id"))
    scanned = cut(licences.scan(docs.select("doc_id", "text", path.alias("path")), carry=("doc_id",)))  # texts are read once
    return licences.inherit(scanned, F.col("doc_id") % 16 == 0).select("doc_id", "path", "licence", "cosine", "origin", "from_dir")


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(spark, sf_dir, "documents"))


def op5_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    machine = toxicity.learn(docs, labels, ~remainder_is(labels["doc_id"], 3, 1))
    return toxicity.score(docs, machine).select("doc_id", remainder_is(F.col("doc_id"), 3, 1).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op7_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(table(spark, sf_dir, "pages"), RULES)


def op8_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op9_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return pii.find(docs, pii.bootstrap(docs))


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode(table(spark, sf_dir, "documents"), vocabulary_path(), digests=True)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_topk_search, op2_language_id, op3_licence_scan, op4_quality_rules, op5_simhash_near_dedup, op6_toxicity, op7_url_filter, op8_source_mix, op9_personal_data, op10_bpe)
}
ORACLE_SQL = {"op1_topk_search": knn.SQL, "op4_quality_rules": quality.SQL, "op8_source_mix": mixing.SQL}
