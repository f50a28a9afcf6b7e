"""What a session needs: the package on the Python workers, and durable cuts of lineage."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

_shipped: dict[str, str] = {}


def ship(spark: SparkSession) -> SparkSession:
    """Send the package to the executors once per application (Spark's own file server; no shared folder is needed)."""
    sc = spark.sparkContext
    if _shipped.get("app") != sc.applicationId:
        root = os.path.dirname(os.path.abspath(__file__))
        path = os.path.join(tempfile.mkdtemp(prefix="canopy-"), "canopy.zip")
        with zipfile.ZipFile(path, "w") as z:
            for folder, _, files in os.walk(root):
                for f in files:
                    if f.endswith(".py"):
                        full = os.path.join(folder, f)
                        z.write(full, os.path.relpath(full, os.path.dirname(root)))
        sc.addPyFile(path)
        _shipped["app"] = sc.applicationId
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors see: the session's checkpoint folder; a temporary one only where none is set."""
    sc = spark.sparkContext
    path = sc.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="canopy-"))
        path = sc.getCheckpointDir()
    return path


def cut(df: DataFrame) -> DataFrame:
    """``df`` written to the shared folder and read back: its plan ends there, and lost executors cost nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/step-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
