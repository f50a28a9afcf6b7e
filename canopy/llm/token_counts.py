"""Token counts through a digest cache.

The key of a count is the SHA-256 of the text (exactly as it is: any other normal form could change the count) with a
digest of the tokenizer file.  Texts whose key is stored cost nothing; of the others each distinct text is encoded
once, and the new counts are appended to the cache.  All documents then get their count by key.

Cases: null text counts as empty, 0 tokens; repeated rows share one count and each give a row; an empty table gives no
rows and an empty cache; other columns are ignored; very long texts are encoded whole.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from canopy.llm import tokens
from canopy.llm.common import shared_dir, slices

NAME = "byte_bpe_50k"
LIMIT = 512
CACHE_SCHEMA = "tokenizer string, digest binary, n_tokens bigint"


def _count(name: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = tokens.load(name)
        for b in slices(batches, "text"):
            n = [len(bpe.encode(t)) // 4 for t in b.column(b.schema.get_field_index("text")).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index("digest")), pa.array(n, pa.int64())], ["digest", "n_tokens"])

    return run


def token_counts(docs: DataFrame, cache_path: str, name: str = NAME, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit.  ``cache_path``: a folder that may hold counts already; misses are added."""
    spark = docs.sparkSession
    spark.createDataFrame([], CACHE_SCHEMA).write.mode("append").parquet(cache_path)
    version = tokens.version(name)
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    digest = F.unhex(F.sha2(text, 256))
    stored = lambda: spark.read.schema(CACHE_SCHEMA).parquet(cache_path).where(F.col("tokenizer") == version)
    # map-side first(): a group of copies moves one text per task, not all of them
    distinct = docs.select(digest.alias("digest"), text.alias("text")).groupBy("digest").agg(F.first("text").alias("text"))
    missing = distinct.join(stored().select("digest"), "digest", "left_anti")
    new = missing.mapInArrow(_count(name), "digest binary, n_tokens bigint")
    new.select(F.lit(version).alias("tokenizer"), "digest", "n_tokens").write.mode("append").parquet(cache_path)
    counts = stored().groupBy("digest").agg(F.max("n_tokens").alias("n_tokens")).select(F.lower(F.hex("digest")).alias("key"), "n_tokens")
    rows = docs.select("doc_id", F.octet_length(text).cast("long").alias("n_bytes"), F.sha2(text, 256).alias("key"))
    # the join has exchanges of its own: the rows of a hot text are split over tasks at run time
    out = rows.join(counts, "key")
    return out.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    # a cache of its own for each call: the query always counts the whole table
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"), f"{shared_dir(spark)}/token-cache-{uuid.uuid4().hex}")
