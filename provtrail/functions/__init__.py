"""Column functions that the trace operators share."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def local_id(kind: str | Column, ordinal: str | Column | int) -> Column:
    """``kind:ordinal``"""
    kind = F.lit(kind) if isinstance(kind, str) else kind
    ordinal = F.lit(ordinal) if isinstance(ordinal, int) else ordinal
    return F.concat_ws(":", kind, F.col(ordinal) if isinstance(ordinal, str) else ordinal.cast("string"))


def string_map(**entries: Column) -> Column:
    """A map of strings; no entries make an empty one."""
    if not entries:
        return F.map_from_arrays(F.array().cast("array<string>"), F.array().cast("array<string>"))
    return F.create_map(*[x for k, v in entries.items() for x in (F.lit(k), v.cast("string"))])


def set_pointer(members: Column) -> Column:
    """Identity of a set of strings: md5 of its sorted members, joined by commas."""
    return F.md5(F.array_join(F.array_sort(members), ","))


def weekday(ts: Column) -> Column:
    return F.date_format(ts, "EEEE")


def visible_in(version: Column) -> Column:
    """Whether a node with columns born and dead shows in a version."""
    return (F.col("born") <= version) & (F.col("dead").isNull() | (version < F.col("dead")))
