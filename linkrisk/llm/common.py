"""What the training-data operators share: shared storage, lineage cuts (both from the core) and per-worker memos."""

from __future__ import annotations

import ctypes
import sys
import types
from collections.abc import Callable, Iterator
from typing import Any

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrisk.plans.lineage import cut, fresh_path, shared_dir

__all__ = ["cut", "fresh_path", "free_name", "map_bounded", "shared_dir", "table", "text_of", "worker_memo"]
_MEMO = "_linkrisk_worker_memo"
#: Bytes after which an Arrow batch for a worker ends, where the session sets no limit of its own.
BATCH_BYTES = 8_000_000
_BATCH_LIMIT = "spark.sql.execution.arrow.maxBytesPerBatch"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(column: str = "text") -> Any:
    return F.coalesce(F.col(column), F.lit(""))


def worker_memo(key: Any, build: Callable[[], Any]) -> Any:
    """One object per Python worker, kept between the tasks that the worker runs."""
    home = sys.modules.setdefault(_MEMO, types.ModuleType(_MEMO)).__dict__
    if key not in home:
        home[key] = build()
    return home[key]


def give_back() -> None:
    """Memory that Arrow and the C library keep for later goes back to the system."""
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


def map_bounded(rows: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: Any, memos: bool = False) -> DataFrame:
    """rows.mapInArrow(run, schema) with little memory of the workers, which live on after their tasks: the session's batches
    are bounded in bytes, what a batch took goes back after it, and unless `memos` those of other operators go first."""
    spark = rows.sparkSession
    if spark.conf.get(_BATCH_LIMIT, None) is None:
        spark.conf.set(_BATCH_LIMIT, str(BATCH_BYTES))

    def bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not memos:
            sys.modules.pop(_MEMO, None)

        def each() -> Iterator[pa.RecordBatch]:
            for b in batches:
                yield b
                del b
                pa.default_memory_pool().release_unused()

        yield from run(each())
        give_back()

    return rows.mapInArrow(bounded, schema)


def free_name(df: DataFrame, stem: str) -> str:
    """A column name that the input does not use (Spark compares names without case)."""
    taken = {c.lower() for c in df.columns}
    while stem.lower() in taken:
        stem = f"_{stem}"
    return stem
