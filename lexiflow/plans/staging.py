"""Written intermediate tables: they cut the lineage and survive lost executors."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_path(spark: SparkSession, tag: str) -> str:
    """A new path in the shared folder of ``spark.checkpoint.dir``. Only where that is unset (local runs) a temporary folder of this machine is used."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.lexiflow.staging", None)
    if not root:
        root = "file://" + tempfile.mkdtemp(prefix="lexiflow-")
        spark.conf.set("spark.lexiflow.staging", root)
    return f"{root.rstrip('/')}/{tag}-{uuid.uuid4().hex[:12]}"


def written(df: DataFrame, tag: str) -> DataFrame:
    """``df`` written as Parquet in the shared folder and read back."""
    spark = df.sparkSession
    path = shared_path(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
