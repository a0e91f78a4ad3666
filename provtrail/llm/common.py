"""Shared pieces: tables in the cluster's shared folder, text columns, and workers' memory."""

from __future__ import annotations

import contextlib
import ctypes
import functools
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.io import cut as written
from ..sources.io import dropped, new_path

__all__ = ["written", "dropped", "new_path", "text_of", "ascii_lower", "alnum_words", "tidied", "trimmed", "SPACE", "NOT_ALNUM"]

#: The white space that separates words, and the ASCII letters.
SPACE = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Fixed value: what separates the words of letters and digits.
NOT_ALNUM = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"

def text_of(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Just doc_id and text: other columns, whatever their names, play no part."""
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def ascii_lower(text: Column) -> Column:
    """A-Z lower-cased and nothing else; ``lower`` does it faster where all is ASCII."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def alnum_words(text: Column) -> Column:
    """Lower-cased words of ASCII letters, digits and all that is not ASCII."""
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), NOT_ALNUM), "")


def trimmed() -> None:
    """Give free memory back to the system."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def tidied(task: Callable[..., Iterator]) -> Callable[..., Iterator]:
    """The task's generator, giving memory back at its end: workers live on, and stages follow each other in them."""

    @functools.wraps(task)
    def run(*args, **options):
        try:
            yield from task(*args, **options)
        finally:
            gc.collect()
            trimmed()

    return run
