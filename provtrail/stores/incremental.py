"""Maintenance of a transitive store when lineage is appended, in any order."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.io import cut
from . import reduced
from .bytrace import by_trace, coded, keyed, matches
from .closure import PAIR, close_codes, closure
from .plain import sizes_of

#: Pairs of traces that a task closes at a time.
APPEND_ROWS = 1_000
#: Pairs of a trace that one task appends to: its closure, and what goes through late pairs, are held there.
APPENDED_PAIRS = 1_000


def append(closed: DataFrame, new: DataFrame) -> DataFrame:
    """The closure with new pairs: what reaches a source meets what a target reaches.

    Only pairs through a new edge are made. The new edges are closed first over
    themselves and the old pairs between their ends.
    """
    closed, new = closed.select(*PAIR), new.select(*PAIR).distinct()
    into = closed.join(new.select("trace_id", F.col("src").alias("dst")).distinct(), ["trace_id", "dst"], "left_semi")
    ends = new.select("trace_id", F.col("dst").alias("src")).distinct()
    between = into.join(ends, ["trace_id", "src"], "left_semi")
    core = closure(new.unionByName(between))
    core = core.join(new.select("trace_id", "src").distinct(), ["trace_id", "src"], "left_semi")
    left = into.select("trace_id", F.col("src").alias("first"), F.col("dst").alias("src")).unionByName(new.select("trace_id", F.col("src").alias("first"), "src")).distinct()
    far = left.join(core, ["trace_id", "src"]).select("trace_id", F.col("first").alias("src"), "dst").distinct()
    right = closed.select("trace_id", F.col("src").alias("dst"), F.col("dst").alias("last")).join(new.select("trace_id", "dst").distinct(), ["trace_id", "dst"], "left_semi")
    beyond = far.join(right, ["trace_id", "dst"]).select("trace_id", "src", F.col("last").alias("dst"))
    return cut(closed.unionByName(far).unionByName(beyond).distinct(), "closure")


def _appended(table: pa.Table) -> Iterator[pa.Table]:
    """``append`` on some whole traces: the closure of the pairs that are not late, then the late ones; counted by trace."""
    traces, (trace,) = coded(table.column("trace_id"))
    names, (src, dst) = coded(table.column("src"), table.column("dst"))
    late = np.asarray(table.column("late").combine_chunks().cast(pa.int8())).astype(bool)
    width = max(len(names), 1)

    def closed(s: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        parts = list(close_codes(s // width, s % width, d % width, width))
        return tuple(np.concatenate([keyed(p[0], p[k], width) for p in parts]) if parts else np.zeros(0, np.int64) for k in (1, 2))

    s, d = keyed(trace, src, width), keyed(trace, dst, width)
    old_s, old_d = closed(s[~late], d[~late])
    new_s, new_d = s[late], d[late]
    into = np.isin(old_d, new_s)
    between = into & np.isin(old_s, new_d)
    core_s, core_d = closed(np.r_[new_s, old_s[between]], np.r_[new_d, old_d[between]])
    mine = np.isin(core_s, new_s)
    core_s, core_d = core_s[mine], core_d[mine]
    starts = np.unique(new_s)
    first, at = np.r_[old_s[into], starts], np.r_[old_d[into], starts]
    # a node of a trace has one number, so a pair is a source and the target's number in the trace
    pair = lambda a, b: a * width + b % width
    row, of = matches(at, core_s)
    far = np.unique(pair(first[row], core_d[of]))
    far_s, far_d = far // width, far // width // width * width + far % width
    right = np.isin(old_s, new_d)
    row, of = matches(far_d, old_s[right])
    done = np.unique(np.r_[pair(old_s, old_d), far, pair(far_s[row], old_d[right][of])])
    n = np.bincount(done // width // width, minlength=len(traces))
    yield pa.table({"trace_id": traces.take(pa.array(np.flatnonzero(n))), "n_pairs": pa.array(n[n > 0].astype(np.int64))})


def append_counts(pairs: DataFrame, late: Column) -> DataFrame:
    """(trace_id, n_pairs) of the closure when the late pairs are appended to that of the others, inside tasks; by ``append`` for giant traces."""
    pairs = pairs.select(*PAIR, late.alias("late")).dropna(subset=PAIR).distinct()
    sizes = sizes_of(pairs, APPENDED_PAIRS)

    def joined(p: DataFrame) -> DataFrame:
        return append(closure(p.where("NOT late")), p.where("late")).groupBy("trace_id").agg(F.count("*").alias("n_pairs"))

    def inside(p: DataFrame) -> DataFrame:
        return by_trace(p, sizes.total, _appended, "trace_id string, n_pairs long", APPEND_ROWS)

    if sizes.giant is None:
        return inside(pairs)
    return inside(pairs.join(sizes.giant, "trace_id", "left_anti")).unionByName(joined(pairs.join(sizes.giant, "trace_id", "left_semi")))


def append_edges(store: reduced.Reduced, pairs: DataFrame, new: DataFrame) -> reduced.Reduced:
    """The reduced store with new pairs: only traces that got some are built anew."""
    touched = new.select("trace_id").distinct()
    again = reduced.build(pairs.join(touched, "trace_id", "left_semi").select(*PAIR).unionByName(new.select(*PAIR)).distinct())
    parts = [old.join(touched, "trace_id", "left_anti").unionByName(fresh) for old, fresh in zip(store.tables().values(), again.tables().values(), strict=True)]
    return reduced.Reduced(*parts)
