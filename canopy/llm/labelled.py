"""The bounded, deterministic sample of labelled documents on which the classifiers are fitted."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def held_out(doc_id: Column) -> Column:
    """True for the rows whose labels are never learnt from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def sample(docs: DataFrame, labels: DataFrame, label: str, most: int) -> DataFrame:
    """doc_id, text, label, key of at most ``most`` labelled documents outside the held-out part.

    Which ones: those with the smallest hash of doc_id, so reruns agree.  The ids are at most ``most`` rows, a bound that allows
    their broadcast; a document labelled twice counts as 1 if any label says so.
    """
    y = labels.select("doc_id", F.col(label).cast("int").alias("label")).where(F.col("label").isin(0, 1) & F.col("doc_id").isNotNull())
    y = y.where(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("label").alias("label"))
    y = y.withColumn("key", F.xxhash64("doc_id")).orderBy("key", "doc_id").limit(most)
    return docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(y), "doc_id")
