"""Bounded samples of labelled rows for fitting classifiers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F


def fold_of(key: str, folds: int) -> Column:
    """crc32 of the key as text, modulo folds; -1 where the key is null."""
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % folds, F.lit(-1))


def labelled_rows(docs: DataFrame, labels: DataFrame, label: str, train: Column, max_rows: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, text, y of about max_rows labelled training rows at most, spread by hash over all of them.

    A key's label is its largest; null labels are left out. Only the sampled keys are broadcast,
    and max_rows is their bound, so the texts are not shuffled.
    """
    own = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull() & train).groupBy(F.col(key).alias("_key")).agg(F.max(F.col(label)).cast("int").alias("y"))
    n = own.count()
    if n > max_rows:
        own = own.where(F.pmod(F.xxhash64("_key"), F.lit(1_000_000)) < int(1_000_000 * max_rows / n))
    d = docs.select(F.col(key).alias("_key"), F.col(text).alias("text"))
    return d.join(F.broadcast(own), "_key").select(F.col("_key").alias("key"), "text", "y")
