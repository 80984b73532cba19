"""Shared by the operators: tables, words and worker batches."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The words of every contract are runs of anything but these six characters.
SPACES = " \t\n\x0b\f\r"
WORD = "[^ \\t\\n\\x0B\\f\\r]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def word_count(text: Column) -> Column:
    """Number of words of a text, 0 for null.

    Each word becomes one character and white space goes, so no array with an object per word is built.
    """
    marks = F.regexp_replace(F.coalesce(text, F.lit("")), WORD, "x")
    return F.length(F.translate(marks, SPACES, "")).cast("long")


def ascii_lower(raw: bytes) -> bytes:
    return raw.lower()  # bytes.lower() changes A-Z only


def _trim() -> None:
    """Gives freed memory back to the system, where the C library can."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


def small(batches, rows: int = 512):
    """Worker: the batches in slices of at most `rows` rows, so that what Python holds of them stays small."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)
        _trim()
