"""A corpus from raw documents to tokens, stage by stage. Each stage is (spark, docs, sf_dir) -> DataFrame; its result is written as Parquet and read again as the next one's docs."""

from __future__ import annotations

import os
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from superstep.llm import bpe, langid, mixing, pii, queries, simhash
from superstep.plans.lineage import shared_dir

def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which a language is found; those without a letter, and null texts, go."""
    judged = langid.identify(docs, langid.learn(docs), keep=tuple(docs.columns))
    return judged.filter(F.col("lang_pred") != langid.UNDETERMINED).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group: the one with the smallest id. Rows without an id can't stand for a group; of these one of each text stays."""
    found = simhash.near_duplicates(docs).select("doc_id", "component_id")
    keep = found.filter("doc_id = component_id").select("doc_id").distinct()
    return docs.join(keep, "doc_id", "left_semi").dropDuplicates(["doc_id"]).unionByName(docs.filter("doc_id IS NULL").dropDuplicates(["text"]))


def mask_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with personal data masked, and their new lengths."""
    return pii.redact(docs, pii.bootstrap(docs)).withColumn("n_chars", F.length("text").cast("bigint")).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it, and not at all if it doesn't. Documents go through the mix whole, so nothing is joined by id."""
    names = [f"__doc{k}" for k in range(len(docs.columns))]
    whole = docs.select("*", *(F.col(c).alias(n) for c, n in zip(docs.columns, names, strict=True)))
    taken = mixing.mix(whole, carry=tuple(names)).filter("taken > 0")
    copies = taken.withColumn("__copy", F.explode(F.sequence(F.lit(1), (F.col("taken") / F.col("size")).cast("int"))))
    return copies.select(*(F.col(n).alias(c) for c, n in zip(docs.columns, names, strict=True)))


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of what is left."""
    return bpe.encode(docs, queries.vocabulary_path())


STAGES = [
    ("language ID", identify_language),
    ("SimHash near-dedup", drop_near_duplicates),
    ("PII", mask_personal_data),
    ("mixing sources to target weights", mix_sources),
    ("BPE encoding and decoding", encode_tokens),
]

#: Profiles, fingerprints, contexts and tokens are beyond SQL; tests/llm holds the pipeline against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows over ``documents``; results between stages lie in the shared folder."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    top = os.path.join(shared_dir(spark), f"pipeline-{uuid.uuid4().hex}")
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{top}/{k}")
        docs = spark.read.parquet(f"{top}/{k}")
    return docs
