"""Reading tables and writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_any(spark: SparkSession, path: str, format: str = "parquet", schema: str | None = None, **options: str) -> DataFrame:
    """csv, json, orc, text or parquet."""
    r = spark.read.format(format).options(**options)
    return (r.schema(schema) if schema else r).load(path)


def write(df: DataFrame, path: str | None, format: str = "parquet", partition_by: list[str] | None = None, mode: str = "errorifexists", table: str | None = None, buckets: int = 0, bucket_by: str = "tree_id") -> None:
    """To files, or - with ``table`` and ``buckets`` - to a table bucketed and sorted by tree, whose joins need no shuffle.  ``noop`` only runs the plan."""
    w = df.write.format(format).mode("overwrite" if format == "noop" else mode)
    if partition_by:
        w = w.partitionBy(*partition_by)
    if table:
        if buckets:
            w = w.bucketBy(buckets, bucket_by).sortBy(bucket_by)
        w.option("path", path).saveAsTable(table) if path else w.saveAsTable(table)
    elif format == "noop":
        w.save()
    else:
        w.save(path)
