"""Helpers shared by the corpus operators: shared storage, staging, row pumps."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


BATCH_ROWS = 1000


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and every executor can reach.

    Taken from ``spark.checkpoint.dir``; only where that is unset (local runs,
    tests) a temporary folder of this machine is used and remembered in the session.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.lexiflow.shared", None)
    if not found:
        found = "file://" + tempfile.mkdtemp(prefix="lexiflow-")
        spark.conf.set("spark.lexiflow.shared", found)
    return found.rstrip("/")


class Scratch:
    """One run's folder below the shared one; tables written here cut the lineage.

    A written table survives the loss of executors. ``drop`` removes a table that
    no later step reads; the others stay, as results are read from them later, until the
    shared folder is cleared.
    """

    def __init__(self, spark: SparkSession, tag: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex[:12]}"

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def keep(self, df: DataFrame, name: str, sort_in: list[str] | None = None) -> DataFrame:
        out = df.sortWithinPartitions(*sort_in) if sort_in else df
        out.write.mode("overwrite").parquet(self.path(name))
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def drop(self, name: str) -> None:
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.path(name))
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def pump(df: DataFrame, schema: str | StructType, work: Callable[[], Callable[[pa.RecordBatch], Iterable[pa.RecordBatch]]]) -> DataFrame:
    """``mapInArrow`` with a per-task set-up: ``work()`` runs once a task and gives
    the function that turns one record batch into others.

    Texts can be long, so the session's record batches are held to ``BATCH_ROWS`` rows."""
    conf = df.sparkSession.conf
    if not 0 < int(conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) <= BATCH_ROWS:
        conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = work()
        for batch in batches:
            if batch.num_rows:
                yield from step(batch)

    return df.mapInArrow(run, schema)


_memos: list[dict] = []


def worker_memo() -> dict:
    """A dictionary that the tasks of a Python worker share, known to ``only``."""
    _memos.append({})
    return _memos[-1]


def only(memo: dict) -> None:
    """Empties the memos of other operators and gives their memory back: a worker outlives the stage that filled them."""
    others = [m for m in _memos if m is not memo and m]
    for m in others:
        m.clear()
    if others:
        gc.collect()
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):  # only glibc has it
            ctypes.CDLL(None).malloc_trim(0)


def slabs(texts: list[str | None], limit: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Index ranges of about ``limit`` characters, so that per-batch lists stay small.
    A single longer text makes a range of its own."""
    at, held = 0, 0
    for i, text in enumerate(texts):
        held += len(text) if text else 0
        if held >= limit:
            yield at, i + 1
            at, held = i + 1, 0
    if at < len(texts):
        yield at, len(texts)
