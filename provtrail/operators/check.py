"""Constraints of the models; each gives the rows that violate it."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import visible_in
from ..schema import EDGE, KEYS, NODE_KEY, TABLES, Trace
from ..sources.io import cut, dropped
from ..stores.bytrace import Coded, Packed, by_trace, coded, keyed, matches
from ..stores.plain import WALKED_PAIRS, sizes_of
from .unified import expand_coded, read_versions

MODELS = ("basic", "firing", "copy", "update", "unified")


def null_ids(trace: Trace) -> DataFrame:
    """(name, n_rows) of the tables that have rows without an id."""
    parts = []
    for name, rows in trace.tables().items():
        missing = reduce(lambda a, b: a | b, [F.col(c).isNull() for c in KEYS[name]])
        parts.append(rows.agg(F.count(F.when(missing, 1)).alias("n_rows")).select(F.lit(name).alias("name"), "n_rows"))
    return reduce(DataFrame.unionByName, parts).where("n_rows > 0")


def single_writer(flow_out: DataFrame) -> DataFrame:
    """Structures that several invocations wrote."""
    return flow_out.groupBy("trace_id", "struct_id").agg(F.count_distinct("inv_id").alias("n_writers")).where("n_writers > 1")


def node_single_writer(trace: Trace) -> DataFrame:
    """Nodes with several makers, which parallel writers of one structure must not cause."""
    return trace.nodes.groupBy(*NODE_KEY).agg(F.count_distinct("created_by").alias("n_makers")).where("n_makers > 1")


def updates_only(trace: Trace) -> DataFrame:
    """Nodes with several parents: something else than insertion or deletion happened."""
    return trace.nodes.groupBy(*NODE_KEY).agg(F.count_distinct(F.coalesce("parent_id", F.lit(""))).alias("n_parents")).where("n_parents > 1")


def _unpeeled(table: pa.Table) -> Iterator[pa.Table]:
    """Edges of some whole traces whose source never runs out of sources of its own."""
    _, (trace,) = coded(table.column("trace_id"))
    names, (src, dst) = coded(table.column("src"), table.column("dst"))
    nodes, code = np.unique(np.r_[keyed(trace, src, len(names)), keyed(trace, dst, len(names))], return_inverse=True)
    src, dst = np.split(code, 2)
    order = np.argsort(src, kind="stable")
    to, start = dst[order], np.searchsorted(src[order], np.arange(len(nodes) + 1))
    left = np.bincount(dst, minlength=len(nodes))
    now, done = np.flatnonzero(left == 0), np.zeros(len(nodes), bool)
    while len(now):
        done[now] = True
        sizes = start[now + 1] - start[now]
        at = np.repeat(start[now] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
        hit, n = np.unique(to[at], return_counts=True)
        left[hit] -= n
        now = hit[left[hit] == 0]
    yield table.filter(pa.array(~done[src]))


def acyclic(edges: DataFrame, most: int = WALKED_PAIRS) -> DataFrame:
    """Edges (trace_id, src, dst) that lie on a cycle or after one: what peeling nodes without sources leaves.

    Traces of up to ``most`` edges are peeled inside tasks, larger ones in rounds.
    Rows with a null are left out; an empty table gives an empty result.
    """
    edges = cut(edges.select("trace_id", "src", "dst").dropna().distinct(), "peel")
    sizes = sizes_of(edges, most)
    schema = "trace_id string, src string, dst string"
    if sizes.giant is None:
        return by_trace(edges, sizes.total, _unpeeled, schema)
    small = by_trace(edges.join(sizes.giant, "trace_id", "left_anti"), sizes.total, _unpeeled, schema)
    left = cut(edges.join(sizes.giant, "trace_id", "left_semi"), "peel")
    n = left.count()
    while n:
        before, left = left, cut(left.join(left.select("trace_id", F.col("dst").alias("src")).distinct(), ["trace_id", "src"], "left_semi"), "peel")
        dropped(before)
        now = left.count()
        if now == n:
            break
        n = now
    return small.unionByName(left)


def lineage_sound(trace: Trace) -> DataFrame:
    """Lineage rows with a reason: the label is not the maker of dst, or src did not show in what it read."""
    made = trace.nodes.select("trace_id", F.col("node_id").alias("dst"), F.col("created_by").alias("inv_id"))
    label = trace.lineage.join(made, ["trace_id", "dst", "inv_id"], "left_anti").select(*EDGE, F.lit("maker").alias("reason"))
    shown = trace.nodes.select("trace_id", F.col("node_id").alias("src"), "born", "dead")
    seen = trace.lineage.join(read_versions(trace), ["trace_id", "inv_id"]).join(shown, ["trace_id", "src"]).where(visible_in(F.col("read")))
    unseen = trace.lineage.join(seen.select(*EDGE), EDGE, "left_anti").select(*EDGE, F.lit("source").alias("reason"))
    return label.unionByName(unseen)


@dataclass(frozen=True)
class Unsound:
    """``lineage_sound`` on whole traces, of their expanded lineage and of ``more`` edges (src, inv_id, dst) in every trace."""

    more: tuple[tuple[str, str, str], ...] = ()

    def __call__(self, x: Coded) -> Iterator[pa.Table]:
        expand_coded(x)
        for edge in self.more:
            traces = np.arange(len(x.traces))
            x.with_edges(*(np.r_[old, new] for old, new in zip((x.trace, x.src, x.inv, x.dst), (traces, *(np.full(len(traces), x.code(name)) for name in edge)), strict=True)))
        made = x.maker >= 0
        to, inv = x.key(x.trace, x.dst), x.inv
        _, code = np.unique(np.r_[to, x.node_key()[made]], return_inverse=True)
        wrong = ~np.isin(code[: len(to)] * x.width + inv, code[len(to) :] * x.width + x.maker[made])
        read = x.read_of_edges()
        edge, node = matches(x.key(x.trace, x.src), x.node_key())
        seen = (read[edge] >= 0) & (x.born[node] <= read[edge]) & ((x.dead[node] < 0) | (read[edge] < x.dead[node]))
        unseen = np.ones(len(to), bool)
        unseen[edge[seen]] = False
        for bad, reason in ((wrong, "maker"), (unseen, "source")):
            rows = x.named(x.trace[bad], src=x.src[bad], inv_id=x.inv[bad], dst=x.dst[bad])
            yield rows.append_column("reason", pa.array([reason] * rows.num_rows, pa.string()))


def lineage_sound_packed(runs: Packed, more: tuple[tuple[str, str, str], ...] = ()) -> DataFrame:
    """``lineage_sound`` of the expanded lineage of traces that lie together, with more edges in each."""
    return runs.then(Unsound(more)).frame(TABLES["lineage"] + ", reason string")


def scopes_overlap(scopes: DataFrame) -> DataFrame:
    """scopes: (trace_id, inv_id, node_id, ancestors). Pairs of invocations of which one's scope holds the other's."""
    chain = scopes.select("trace_id", F.col("inv_id").alias("inner"), F.explode(F.array_append("ancestors", F.col("node_id"))).alias("node_id"))
    tops = scopes.select("trace_id", F.col("inv_id").alias("outer"), "node_id")
    return chain.join(tops, NODE_KEY).where("inner <> outer").select("trace_id", F.least("inner", "outer").alias("one"), F.greatest("inner", "outer").alias("other")).distinct()


def applied(tree: DataFrame, inserts: DataFrame, deletes: DataFrame, order: list[str]) -> DataFrame:
    """tree (trace_id, node_id, parent_id) after the deltas of the invocations, one after another.

    An insert needs its parent in the tree, a deletion takes descendants along.
    """
    for inv in order:
        added = inserts.where(F.col("inv_id") == inv).select(*NODE_KEY, "parent_id")
        added = added.join(tree.select("trace_id", F.col("node_id").alias("parent_id")), ["trace_id", "parent_id"], "left_semi").select(*NODE_KEY, "parent_id")
        tree = cut(tree.unionByName(added), "apply")
        gone = deletes.where(F.col("inv_id") == inv).select(*NODE_KEY)
        while not gone.isEmpty():
            children = tree.join(gone.select("trace_id", F.col("node_id").alias("parent_id")), ["trace_id", "parent_id"], "left_semi").select(*NODE_KEY)
            tree, gone = cut(tree.join(gone, NODE_KEY, "left_anti"), "apply"), cut(children, "gone")
    return tree


def independent(tree: DataFrame, inserts: DataFrame, deletes: DataFrame, one: str, other: str) -> bool:
    """Whether two invocations' deltas give the same tree in either order."""
    a, b = (applied(tree, inserts, deletes, order) for order in ([one, other], [other, one]))
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def conforms(trace: Trace, model: str) -> bool:
    """Whether a model of computation allows the trace.

    ``basic``: an actor fires once in a trace and a structure has one writer;
    ``firing``: one writer; ``copy``: one writer and no node in two versions;
    ``update``: one maker for each node and one parent; ``unified``: that, and sound acyclic lineage.
    """
    if model not in MODELS:
        raise ValueError(f"model is one of {MODELS}")
    if model in ("basic", "firing", "copy") and not single_writer(trace.flow_out).isEmpty():
        return False
    if model == "basic":
        return trace.invocations.groupBy("trace_id", "actor").count().where("count > 1").isEmpty()
    if model == "firing":
        return True
    if model == "copy":
        return trace.nodes.where("dead IS NULL OR dead > born + 1").join(trace.structures, "trace_id").where("version_seq > born AND (dead IS NULL OR version_seq < dead)").isEmpty()
    fine = node_single_writer(trace).isEmpty() and updates_only(trace).isEmpty()
    return fine and (model == "update" or (lineage_sound(trace).isEmpty() and acyclic(trace.lineage).isEmpty()))
