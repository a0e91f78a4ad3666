"""Fine-grained lineage, written at the highest node and expanded where needed."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import visible_in
from ..schema import EDGE, NODE_KEY, TABLES, Trace
from ..stores.bytrace import Coded, Packed, matches, unique_rows


def read_versions(trace: Trace) -> DataFrame:
    """(trace_id, inv_id, read): the latest version an invocation read."""
    read = trace.flow_in.join(trace.structures, ["trace_id", "struct_id"])
    return read.groupBy("trace_id", "inv_id").agg(F.max("version_seq").alias("read"))


def expand(trace: Trace) -> DataFrame:
    """Lineage with every edge from a collection repeated for its descendants in the version read."""
    lineage = trace.lineage.join(read_versions(trace), ["trace_id", "inv_id"], "left")
    below = trace.nodes.select("trace_id", F.col("node_id").alias("leaf"), "born", "dead", F.explode("ancestors").alias("src"))
    inside = lineage.join(below, ["trace_id", "src"]).where(visible_in(F.col("read")))
    return trace.lineage.select(*EDGE).unionByName(inside.select("trace_id", F.col("leaf").alias("src"), "inv_id", "dst")).distinct()


def compact(trace: Trace) -> DataFrame:
    """Lineage without the edges that an edge of the same invocation and target from an ancestor implies."""
    chain = trace.nodes.select("trace_id", F.col("node_id").alias("src"), F.explode("ancestors").alias("above"))
    edges = trace.lineage.select(*EDGE).distinct()
    above = edges.withColumnRenamed("src", "above")
    implied = edges.join(chain, ["trace_id", "src"]).join(above, ["trace_id", "above", "inv_id", "dst"], "left_semi")
    return edges.join(implied.select(*EDGE), EDGE, "left_anti")


def maker_labels(pairs: DataFrame, trace: Trace) -> DataFrame:
    """Full lineage rows from pairs: the invocation is the maker of dst."""
    makers = trace.nodes.where("created_by IS NOT NULL").select("trace_id", F.col("node_id").alias("dst"), F.col("created_by").alias("inv_id"))
    return pairs.join(makers, ["trace_id", "dst"]).select(*EDGE)


def triples_of(pairs: DataFrame, lineage: DataFrame) -> DataFrame:
    """The same where nodes are not at hand: the label is the one dst has in the lineage."""
    makers = lineage.select("trace_id", "dst", "inv_id").distinct()
    return pairs.join(makers, ["trace_id", "dst"]).select(*EDGE)


def expand_coded(x: Coded) -> None:
    """``expand`` on the rows of some whole traces."""
    read = x.read_of_edges()
    edge, pair = matches(x.key(x.trace, x.src), x.key(x.node_trace[x.below], x.above))
    leaf = x.below[pair]
    seen = (read[edge] >= 0) & (x.born[leaf] <= read[edge]) & ((x.dead[leaf] < 0) | (read[edge] < x.dead[leaf]))
    edge, leaf = edge[seen], leaf[seen]
    rows = [np.r_[a, b] for a, b in ((x.trace, x.trace[edge]), (x.src, x.node[leaf]), (x.inv, x.inv[edge]), (x.dst, x.dst[edge]))]
    once = unique_rows(*rows)
    x.with_edges(*(r[once] for r in rows))


def compact_coded(x: Coded) -> None:
    """``compact`` on the rows of some whole traces."""
    once = unique_rows(x.trace, x.src, x.inv, x.dst)
    x.with_edges(x.trace[once], x.src[once], x.inv[once], x.dst[once])
    edge, pair = matches(x.key(x.trace, x.src), x.node_key()[x.below])
    firing = np.unique(x.key(x.trace, x.inv), return_inverse=True)[1]
    step = np.unique(firing * x.width + x.dst, return_inverse=True)[1]
    implied = edge[np.isin(step[edge] * x.width + x.above[pair], step * x.width + x.src)]
    left = np.ones(len(x.src), bool)
    left[implied] = False
    x.with_edges(x.trace[left], x.src[left], x.inv[left], x.dst[left])


@dataclass(frozen=True)
class EdgesOf:
    """The lineage of some whole traces after changes to it."""

    changes: tuple

    def __call__(self, x: Coded) -> Iterator[pa.Table]:
        for change in self.changes:
            change(x)
        yield x.edges()


def expand_packed(runs: Packed) -> DataFrame:
    """``expand`` of traces that lie together."""
    return runs.then(EdgesOf((expand_coded,))).frame(TABLES["lineage"])


def compact_packed(runs: Packed) -> DataFrame:
    """``compact`` of the expanded lineage of traces that lie together."""
    return runs.then(EdgesOf((expand_coded, compact_coded))).frame(TABLES["lineage"])
