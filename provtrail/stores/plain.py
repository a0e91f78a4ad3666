"""The naive store: immediate pairs P(node, dependency), traversed for each query."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..sources.io import cut
from .bytrace import by_trace, coded, keyed
from .closure import closure

#: Pairs of a trace that one task walks, some 100 bytes each.
WALKED_PAIRS = 500_000
#: Rounds after which their nodes become one table.
MERGE_ROUNDS = 10


def pairs_of(lineage: DataFrame) -> DataFrame:
    """Immediate pairs, each once."""
    return lineage.select("trace_id", "src", "dst").distinct()


def close(pairs: DataFrame, strategy: str = "auto") -> DataFrame:
    """The plain transitive store."""
    return closure(pairs, strategy)


def _walk(rows: pa.Table) -> Iterator[pa.Table]:
    """Nodes that the starts (rows without dst) reach in their traces, the starts included; level by level over some whole traces."""
    traces, (trace,) = coded(rows.column("trace_id"))
    names, (src, dst) = coded(rows.column("src"), rows.column("dst"))
    width, given = max(len(names), 1), dst < 0
    first, src, dst = keyed(trace[given], src[given], width), keyed(trace[~given], src[~given], width), keyed(trace[~given], dst[~given], width)
    nodes = np.unique(np.concatenate([first, src, dst]))
    first, src, dst = (np.searchsorted(nodes, x) for x in (first, src, dst))
    order = np.argsort(src, kind="stable")
    dst = dst[order]
    start = np.searchsorted(src[order], np.arange(len(nodes) + 1))
    seen = np.zeros(len(nodes), bool)
    new = np.unique(first)
    while len(new):
        seen[new] = True
        sizes = start[new + 1] - start[new]
        at = np.repeat(start[new] - np.r_[0, np.cumsum(sizes)[:-1]], sizes) + np.arange(sizes.sum())
        new = np.unique(dst[at])
        new = new[~seen[new]]
    found = nodes[seen]
    yield pa.table({"trace_id": traces.take(pa.array(found // width)), "node": names.take(pa.array(found % width))})


def reach_frontier(pairs: DataFrame, starts: DataFrame, rounds: list[int] | None = None) -> DataFrame:
    """The recursive traversal, one join a round over all traces at once; ``rounds`` gets the new nodes of each round."""
    seen = new = cut(starts.select("trace_id", "node").distinct(), "frontier")
    step, parts = pairs.select("trace_id", F.col("src").alias("node"), F.col("dst").alias("next")), 0
    while True:
        more = new.join(step, ["trace_id", "node"]).select("trace_id", F.col("next").alias("node")).distinct()
        counted = Observation()
        new = cut(more.join(seen, ["trace_id", "node"], "left_anti").observe(counted, F.count("*").alias("n")), "frontier")
        n = counted.get["n"]
        if rounds is not None:
            rounds.append(n)
        if not n:
            return seen
        parts += 1
        seen = seen.unionByName(new)
        if parts == MERGE_ROUNDS:  # else each round would read a table of every round before
            seen, parts = cut(seen, "frontier"), 0


def exists_frontier(pairs: DataFrame, a: DataFrame | None, b: DataFrame | None) -> DataFrame:
    """(trace_id) of traces with a path from a to b, by rounds; a trace is left at its first hit."""
    step = pairs.select("trace_id", F.col("src").alias("node"), F.col("dst").alias("next"))
    first = step if a is None else step.join(a.select("trace_id", "node").distinct(), ["trace_id", "node"], "left_semi")
    seen = new = cut(first.select("trace_id", F.col("next").alias("node")).distinct(), "frontier")
    if b is None:
        return seen.select("trace_id").distinct()
    b, hits = cut(b.select("trace_id", "node").distinct(), "targets"), []
    while not new.isEmpty():
        hits.append(cut(new.join(b, ["trace_id", "node"], "left_semi").select("trace_id").distinct(), "hits"))
        left = new.join(hits[-1], "trace_id", "left_anti")
        more = left.join(step, ["trace_id", "node"]).select("trace_id", F.col("next").alias("node")).distinct()
        new = cut(more.join(seen, ["trace_id", "node"], "left_anti"), "frontier")
        seen = seen.unionByName(new)
    return reduce(DataFrame.unionByName, hits).distinct() if hits else seen.select("trace_id").limit(0)


@dataclass(frozen=True)
class Sizes:
    """How many pairs there are, and the traces (trace_id) too large for one task, if any."""

    total: int
    giant: DataFrame | None


def sizes_of(pairs: DataFrame, grouped_pairs: int = WALKED_PAIRS) -> Sizes:
    sizes = cut(pairs.groupBy("trace_id").agg(F.count("*").alias("n")), "sizes")
    total, most = sizes.agg(F.sum("n"), F.max("n")).first()
    return Sizes(total or 0, sizes.where(F.col("n") > grouped_pairs).select("trace_id") if (most or 0) > grouped_pairs else None)


def reach(pairs: DataFrame, starts: DataFrame, strategy: str = "auto", sizes: Sizes | None = None) -> DataFrame:
    """(trace_id, node) that starts (trace_id, node) reach over pairs, themselves included.

    Traces up to a size are walked inside one task, many small ones together,
    larger ones in rounds; ``frontier`` and ``grouped`` force one of both.
    ``sizes`` saves counting the pairs again.
    """
    starts = starts.select("trace_id", "node").distinct()
    pairs = pairs.select("trace_id", "src", "dst")
    if strategy == "frontier":
        return reach_frontier(pairs, starts)
    sizes = sizes or sizes_of(pairs)

    def walk(p: DataFrame, s: DataFrame) -> DataFrame:
        first = s.select("trace_id", F.col("node").alias("src"), F.lit(None).cast("string").alias("dst"))
        return by_trace(p.unionByName(first), sizes.total, _walk, "trace_id string, node string")

    if strategy == "grouped" or sizes.giant is None:
        return walk(pairs, starts)
    parts = [how(pairs.join(sizes.giant, "trace_id", j), starts.join(sizes.giant, "trace_id", j)) for how, j in ((walk, "left_anti"), (reach_frontier, "left_semi"))]
    return parts[0].unionByName(parts[1])
