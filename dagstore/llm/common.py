"""What the operators of this subpackage share."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows up to which a table of ids may be broadcast (64-bit ids, so 32 MB); beyond it, joins shuffle.
BROADCAST_IDS = 4_000_000

#: ASCII white space, the separators of words in most contracts.
WORD = "[^\\x20\\x09-\\x0D]+"


def words(text: Column) -> Column:
    """Words between ASCII white space; null gives an empty array."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), "[\\x20\\x09-\\x0D]+"), "")


def small(df: DataFrame, limit: int = BROADCAST_IDS) -> DataFrame:
    """df with a broadcast hint if it is proven to have at most `limit` rows, else df as it is."""
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df


def crc_mod(doc_id: Column, n: int) -> Column:
    """crc32 of the id as text, modulo n; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(n))


def positions(n: Column, width: int = 1) -> Column:
    """[0 .. n - width], empty if n is less than width."""
    return F.when(n >= width, F.sequence(F.lit(0), n - F.lit(width))).otherwise(F.array().cast("array<int>"))


def give_back() -> None:
    """Freed memory goes back to the system."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc has it
    if trim:
        trim(0)


def trimmed(run: Callable) -> Callable:
    """A function over Arrow batches that gives freed memory back at its end: Spark keeps its workers, and an idle one counts like a busy one."""

    def whole(*args):
        yield from run(*args)
        give_back()

    return whole


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000) -> Iterator[None]:
    """What is run inside hands at most so many rows at once to Python: each batch is held by the JVM, on its way and by the worker."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = int(spark.conf.get(name))
    if not 0 < before <= rows:
        spark.conf.set(name, str(rows))
    try:
        yield
    finally:
        spark.conf.set(name, str(before))
