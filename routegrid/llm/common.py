"""Things every text operator needs: input normalisation, the shared folder, written intermediate tables, byte-balanced batches."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


#: Most bytes of whole texts that go to a worker process at a time.
BATCH_BYTES = 2 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(docs: DataFrame, *extra: str) -> DataFrame:
    """doc_id as a long, text with null as the empty string, and the extra columns asked for."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"), *extra)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share (spark.checkpoint.dir). A local one is made only where that is unset, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = os.environ.get("ROUTEGRID_LOCAL_SHARED") or os.environ.setdefault("ROUTEGRID_LOCAL_SHARED", tempfile.mkdtemp(prefix="routegrid-"))
    return found if "://" in found or found.startswith("file:") else f"file://{found}"


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/routegrid/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a Parquet table in the shared folder: computed once, and no lost executor takes it along."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def tidied(work: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """`work` over a task's batches, after which its worker process gives the memory it no longer uses back to the system.

    Worker processes outlive tasks and share an executor's memory with the workers of later stages.
    """

    def run(batches):
        yield from work(batches)
        give_back()

    return run


def give_back() -> None:
    """Returns the memory this process no longer uses to the system."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def in_batches(df: DataFrame, work: Callable[[Iterator], Iterator], schema) -> DataFrame:
    """df through `work`, tidied, in Arrow batches of about BATCH_BYTES; a larger row goes alone.

    Spark's own limit lets a batch of long texts fill 64 MB in the JVM and again in each worker. It can only be lowered in the session,
    so it is, unless the session has a limit of its own choice.
    """
    conf, key = df.sparkSession.conf, "spark.sql.execution.arrow.maxBytesPerBatch"
    if conf.get(key) == f"{64 << 20}b":  # a default given to get() would hide Spark's own
        conf.set(key, f"{BATCH_BYTES}b")
    return df.mapInArrow(tidied(work), schema)


def by_bytes(sizes: list[int], most: int) -> Iterator[tuple[int, int]]:
    """Ranges of neighbouring items that hold at most `most` bytes each (or one larger item)."""
    start, held = 0, 0
    for i, n in enumerate(sizes):
        if held and held + n > most:
            yield start, i
            start, held = i, 0
        held += n
    if start < len(sizes):
        yield start, len(sizes)
