"""Intermediate tables of iterative operators, written to the folder that all executors share."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = os.environ.get("ROUTEGRID_LOCAL_SHARED") or os.environ.setdefault("ROUTEGRID_LOCAL_SHARED", tempfile.mkdtemp(prefix="routegrid-"))
    return found if "://" in found or found.startswith("file:") else f"file://{found}"


def written(df: DataFrame, name: str) -> DataFrame:
    """df, computed once and read back from Parquet: lineage ends here and no lost executor takes it along."""
    path = f"{shared_dir(df.sparkSession)}/routegrid/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
