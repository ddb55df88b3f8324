"""A bounded sample of labelled rows to fit a model on, the same at any cluster size."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def chosen_ids(labels: DataFrame, label: Column, per_label: int) -> dict[int, object]:
    """doc_id -> label of up to `per_label` documents of each label, by a hash of doc_id; nulls don't count."""
    ids = labels.select(F.col("doc_id").cast("long").alias("doc_id"), label.alias("label")).where("doc_id IS NOT NULL AND label IS NOT NULL").distinct()
    order = Window.partitionBy("label").orderBy(F.xxhash64("doc_id"), "doc_id")
    rows = ids.withColumn("n", F.row_number().over(order)).where(F.col("n") <= per_label).select("doc_id", "label").orderBy("label", "doc_id").collect()
    return {r["doc_id"]: r["label"] for r in rows}


def texts_of(docs: DataFrame, ids: Iterable[int]) -> DataFrame:
    """(doc_id, text) of the given documents."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where(F.col("doc_id").isin(list(ids))).where("text IS NOT NULL")


def labelled_texts(docs: DataFrame, label: Column, per_label: int) -> list[tuple[int, str, object]]:
    """Up to `per_label` (doc_id, text, label) rows of each label.

    The choice reads ids and labels only; texts are fetched for the chosen ids, so
    Parquet skips the row groups that hold none.
    """
    of = chosen_ids(docs, label, per_label)
    if not of:
        return []
    rows = texts_of(docs, of).collect()
    seen = {}
    for r in sorted(rows, key=lambda r: (r["doc_id"], r["text"])):
        seen.setdefault(r["doc_id"], r["text"])
    return [(i, seen[i], of[i]) for i in sorted(seen)]
