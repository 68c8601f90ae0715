"""What the corpus operators share: word rule, Arrow batches, null handling."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are runs of characters other than the six ASCII blanks (fixed value).
WORD = r"[^\x20\x09-\x0D]+"
#: Rows in one Arrow batch.  Texts are long, so batches are short.
BATCH_ROWS = 256


def short_batches(spark: SparkSession, rows: int = BATCH_ROWS) -> None:
    """Bound what a Python worker holds at once: whole texts come in batches of so many rows."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def raw_texts(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column; null is the empty text."""
    return [b"" if x is None else x for x in column.cast(pa.binary()).to_pylist()]


def words_of(raw: bytes) -> list[bytes]:
    """Words of a text in UTF-8.  The blanks are ASCII, so cutting the bytes cuts between code points;
    ``bytes.split()`` cuts at just these six."""
    return raw.split()


def word_count(text: Column) -> Column:
    """Number of words, in the JVM; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def narrow(df: DataFrame, *names: str) -> DataFrame:
    """Only the columns an operator reads, so that others can't clash with its own."""
    return df.select(*[F.col(f"`{n}`") for n in names])


_STATE: dict = {}


def worker_state(key: tuple, make):
    """What a Python worker keeps from task to task, for one operator at a time: another operator's
    state goes first, so that a long-lived worker never holds the caches of several."""
    if key not in _STATE:
        fresh_worker()
        _STATE[key] = make()
    return _STATE[key]


def fresh_worker() -> None:
    """Give back what earlier tasks of this worker kept or freed."""
    import ctypes
    import gc

    _STATE.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)
