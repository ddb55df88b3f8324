"""A corpus from documents to token shards: language, near copies, benchmark leaks, mixture, shards.

Each stage is one operator of the llm package.  run() writes each stage's result in
the shared folder before the next one reads it, so a lost executor costs one stage at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tracemart.llm import decontaminate, language, mixture, simhash, wavelet
from tracemart.llm.shared import drop_tables, tables, written


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return language.keep_languages(docs, language.fit(docs))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.drop_near_duplicates(docs)


def without_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.remove_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixture.mix(docs)


def token_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return wavelet.shards(docs)


STAGES = [
    ("known_language", known_language),
    ("near_copies", near_copies),
    ("without_leaks", without_leaks),
    ("mixed", mixed),
    ("token_shards", token_shards),
]

#: Trained models and a fingerprint search can't be put in SQL; tests/llm compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies STAGES to the documents of sf_dir: one row per token shard.

    A stage's table replaces the former one and whatever its operator wrote, which are
    dropped.  Null and empty texts, and texts of no known language, go in the first stage; of
    documents with near texts the least id stays, with all rows that repeat it; rows of
    null id are in no such group and are mixed like others.  Further columns, whatever their names, are kept
    up to the last stage.  An empty table gives no shard.
    """
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    others = set(tables())
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
        made = [t for t in tables() if t not in others]
        drop_tables(spark, made[:-1])
    return STAGES[-1][1](spark, docs, sf_dir)
