"""Small helpers that several operators use."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scratch import Scratch

__all__ = ["Scratch", "bound", "only", "pieces", "released", "sent_if_small", "small_batches"]

#: Spark's bound on the bytes of rows that go to a Python worker at once.
BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"


def pieces(batches: Iterator[pd.DataFrame], rows: int = 500) -> Iterator[pd.DataFrame]:
    """Batches of at most `rows` rows, so that what a batch unfolds to stays small beside it; before and after, the worker gives free memory back."""
    released()
    for batch in batches:
        for at in range(0, len(batch), rows):
            yield batch.iloc[at : at + rows]
    released()


def released() -> None:
    """Free memory of this process goes back to the system: Spark keeps workers for later tasks, and several of them share an executor's memory."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass


def small_batches(spark: SparkSession, most: int = 2 << 20) -> None:
    """From now on rows go to the session's Python workers in batches of about `most` bytes at most, unless the session asks for less.

    Else batches end by rows alone, some ten thousand whole texts, which the executor and the worker hold several times over.
    """
    now = spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(BATCH_BYTES))
    if not 0 < now <= most:
        spark.conf.set(BATCH_BYTES, str(most))


def only(df: DataFrame, **columns: str) -> DataFrame:
    """The named columns alone, under new names; other columns of the input cannot clash with those an operator makes."""
    return df.select(*[df[old].alias(new) for new, old in columns.items()])


def sent_if_small(df: DataFrame, most: int) -> DataFrame:
    """A written table, to be sent to every task if it has at most `most` rows; a larger one is left to a shuffle join."""
    return F.broadcast(df) if df.count() <= most else df


def bound(value: Column, use) -> Column:
    """use(value) with the value evaluated once a row, however often or in whatever loop `use` refers to it."""
    return F.transform(F.array(value), use)[0]
