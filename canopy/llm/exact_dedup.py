"""Exact duplicates through content-defined chunk recipes, with DataFrame functions only.

A text without its white space is cut where its own content says so: after at least ``CHUNK_MIN`` code points at the
next sentence mark, at ``CHUNK_MAX`` at the latest.  A document becomes its *recipe*, the ordered list of 64-bit
chunk identifiers.  Identifiers are verified in a chunk table: no identifier may stand for two contents (a SHA-256 part
of each content is compared); should one do so, the digest of the whole text joins the recipe as a key.  Only recipes and
digests move between machines, long texts never do.

Cases: null text counts as empty; all texts of white space only are equal; repeated rows are members of their group like
any other (``kept`` holds for each row that carries the kept ``doc_id``; a null one is kept like another); an empty table gives no rows; other columns
are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from canopy.llm.common import SPACE, cut

CHUNK_MIN, CHUNK_MAX = 512, 4096


def chunks(normal: Column, least: int = CHUNK_MIN, most: int = CHUNK_MAX) -> Column:
    """The content-defined chunks of a text; joined, they give the text again."""
    tail = max(1, most - least - 1)
    return F.regexp_extract_all(normal, F.lit(rf"(?s).{{1,{least}}}(?:[^.!?;]{{0,{tail}}}+[.!?;]?)"), F.lit(0))


def recipes(docs: DataFrame, id_bits: int = 64) -> DataFrame:
    """doc_id, n_chars, text_sha256, recipe (chunk identifiers), proof (SHA-256 parts of the same chunks)."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    parts = docs.select("doc_id", F.length(text).cast("long").alias("n_chars"), F.regexp_replace(text, SPACE, "").alias("normal"))
    parts = parts.withColumn("parts", chunks(F.col("normal")))
    short = F.lit(2 ** min(id_bits, 62))
    return parts.select(
        "doc_id",
        "n_chars",
        F.sha2("normal", 256).alias("text_sha256"),
        F.transform("parts", lambda c: F.xxhash64(c) if id_bits >= 64 else F.pmod(F.xxhash64(c), short)).alias("recipe"),
        F.transform("parts", lambda c: F.conv(F.substring(F.sha2(c, 256), 1, 15), 16, 10).cast("long")).alias("proof"),
    )


def chunk_table(rows: DataFrame) -> DataFrame:
    """One row per identifier: uses, and whether all its uses have one content."""
    each = rows.select(F.explode(F.arrays_zip("recipe", "proof")).alias("c")).select(F.col("c.recipe").alias("chunk_id"), F.col("c.proof").alias("proof"))
    t = each.groupBy("chunk_id").agg(F.count(F.lit(1)).alias("uses"), F.min("proof").alias("low"), F.max("proof").alias("high"))
    return t.select("chunk_id", "uses", (F.col("low") == F.col("high")).alias("verified"))


def exact_duplicates(docs: DataFrame, id_bits: int = 64) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    rows = cut(recipes(docs, id_bits).withColumn("recipe_key", F.md5(F.concat_ws(",", F.col("recipe").cast("array<string>")))))
    clash = chunk_table(rows).where(~F.col("verified")).limit(1).count()
    key = ["recipe", "text_sha256"] if clash else ["recipe"]
    rows = rows.withColumn("recipe_key", F.concat("recipe_key", "text_sha256")) if clash else rows
    # the most code points first, then the smallest doc_id
    best = F.max(F.struct(F.col("n_chars"), (-F.col("doc_id")).alias("neg_id"))).alias("best")
    groups = rows.groupBy(*key).agg(F.count(F.lit(1)).alias("group_size"), best, F.first("recipe_key").alias("recipe_key"))
    groups = groups.select("recipe_key", "group_size", (-F.col("best.neg_id")).alias("keep_id"))
    # a hot group is one row here; the join has exchanges of its own, so the many rows on the other side are split at run time
    out = rows.select("doc_id", "text_sha256", "recipe_key").join(groups, "recipe_key")
    return out.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def keep_first(docs: DataFrame) -> DataFrame:
    """``docs`` without the rows that exact deduplication drops."""
    kept = exact_duplicates(docs).where("kept").select(F.col("doc_id").alias("_kept_id")).distinct()
    return docs.join(kept, F.col("doc_id").eqNullSafe(F.col("_kept_id")), "left_semi")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))


SQL = r"""
WITH n AS (SELECT doc_id, length(coalesce(text, '')) AS n_chars,
                  sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256 FROM documents),
r AS (SELECT *, first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY n_chars DESC, doc_id) AS keep_id,
             count(*) OVER (PARTITION BY text_sha256) AS group_size FROM n)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM r
"""
