"""Small shared pieces of the Arrow-based operators."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def release() -> None:
    """Hand memory that is free back to the system: a worker is used again, and else keeps the most that any task took."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc's
    if trim is not None:
        trim(0)


def arrow_map(df: DataFrame, fn: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """``mapInArrow`` for a function of one batch; batches without rows are skipped."""

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                yield from fn(batch)
        release()

    return df.mapInArrow(run, schema)


def text_columns(df: DataFrame, *names: str, text: str = "text") -> DataFrame:
    """Only the columns an operator reads, with a null text as an empty one."""
    return df.select(*names, F.coalesce(F.col(text), F.lit("")).alias("text"))


def free_name(df: DataFrame, name: str) -> str:
    """``name``, or a longer one, that no column of ``df`` has."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def without_columns(df: DataFrame, *names: str) -> DataFrame:
    """``df`` without columns that an operator is about to add."""
    return df.select(*(F.col(f"`{c}`") for c in df.columns if c.lower() not in {n.lower() for n in names}))
