"""Helpers shared by the text operators: tables, shared folders, text normalisation."""

from __future__ import annotations

import ctypes
import functools
import gc
import string
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from profilespark.session import cut, forget, remove, scratch, shared_dir, stored, written

__all__ = ["BROADCAST_BYTES", "WORD", "ascii_lower", "cut", "forget", "gathered", "packed", "released", "remove", "scratch", "shared_dir", "slices", "small", "small_batches", "stored", "table", "trim", "written"]

#: What separates words: blank, and tab to carriage return.
WORD = r"[^\x20\x09-\x0D]+"
#: A small side is broadcast up to this many estimated bytes; beyond it the join shuffles.
BROADCAST_BYTES = 32 << 20
#: Rows of a partition of what ``gathered`` returns.
PART_ROWS = 1 << 16


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def gathered(df: DataFrame) -> tuple[DataFrame, int]:
    """``df`` with its lineage cut, and its number of rows. Few rows are not left to many tasks, each of which would deal them on in files of its
    own: about PART_ROWS go to a partition, and there is one for each core at least."""
    df = cut(df)
    n = df.count()
    return df.coalesce(max(df.sparkSession.sparkContext.defaultParallelism, -(-n // PART_ROWS))), n


def packed(docs: DataFrame) -> DataFrame:
    """Each row of docs as one struct ``row``, so that working columns cannot clash with its own; undo with select("row.*")."""
    return docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"))


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only. Pure ASCII texts take the built-in's fast path, which is the same there."""
    return F.when(F.octet_length(c) == F.char_length(c), F.lower(c)).otherwise(
        F.translate(c, string.ascii_uppercase, string.ascii_lowercase)
    )


def small(df: DataFrame, rows: int, row_bytes: int) -> DataFrame:
    """df with a broadcast hint if ``rows`` (counted by the caller) of ``row_bytes`` each stay under the bound."""
    return F.broadcast(df) if rows * row_bytes <= BROADCAST_BYTES else df


def small_batches(df: DataFrame, rows: int = 1024) -> DataFrame:
    """``df``, whose session now sends at most ``rows`` rows of whole texts to a worker at once. Batches are buffers outside the heap, which the executor keeps."""
    conf, name = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(name)) <= rows:
        conf.set(name, str(rows))
    return df


def slices(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """The batches in slices, so that what is derived from a batch is held for a few rows at a time."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def trim() -> None:
    """Give memory that is no longer used back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not the GNU C library
        pass


def released(work: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``work`` for mapInArrow that gives memory back to the system when a task ends, as workers live on between stages."""

    @functools.wraps(work)
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from work(batches)
        trim()

    return run
