"""Nested data: read scopes, updates that share nodes, and copies that don't."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import local_id
from ..schema import NODE_KEY, Trace
from ..stores.bytrace import Coded, Packed, latest, matches


def creators(trace: Trace) -> DataFrame:
    return trace.nodes.select(*NODE_KEY, "created_by")


def deleters(trace: Trace) -> DataFrame:
    """All invocations that deleted a node; branches may give it several."""
    return trace.deletions.groupBy(*NODE_KEY).agg(F.array_sort(F.collect_set("inv_id")).alias("deleted_by"))


def match_scope(nodes: DataFrame, matches: DataFrame, actor: str) -> DataFrame:
    """(trace_id, inv_id, ordinal, scope): a firing for each matched node, in document order."""
    found = nodes.join(matches.select(*NODE_KEY).distinct(), NODE_KEY, "left_semi")
    order = F.row_number().over(Window.partitionBy("trace_id").orderBy("path", "node_id"))
    found = found.select("trace_id", F.col("node_id").alias("scope"), order.alias("ordinal"))
    return found.select("trace_id", local_id(actor, "ordinal").alias("inv_id"), "ordinal", "scope")


def apply_updates(nodes: DataFrame, inserts: DataFrame, deletions: DataFrame, version: DataFrame) -> DataFrame:
    """Nodes of all versions after deltas, with born and dead.

    inserts are node rows without born and dead; deletions name (trace_id,
    node_id, inv_id); version maps (trace_id, inv_id) to the version_seq the
    invocation writes. Invocations that map to one version write it in parallel.
    A deleted node takes its subtree along.
    """
    made = inserts.drop("born", "dead").join(version.select("trace_id", F.col("inv_id").alias("created_by"), F.col("version_seq").alias("born")), ["trace_id", "created_by"])
    all_nodes = nodes.unionByName(made.withColumn("dead", F.lit(None).cast("int")).select(*nodes.columns))
    gone = deletions.join(version, ["trace_id", "inv_id"]).groupBy(*NODE_KEY).agg(F.min("version_seq").alias("gone"))
    chain = all_nodes.select(*NODE_KEY, F.explode(F.array_append("ancestors", F.col("node_id"))).alias("above"))
    first = chain.join(gone.withColumnRenamed("node_id", "above"), ["trace_id", "above"]).groupBy(*NODE_KEY).agg(F.min("gone").alias("gone"))
    return all_nodes.join(first, NODE_KEY, "left").withColumn("dead", F.least("dead", "gone")).drop("gone").select(*nodes.columns)


def _updated(x: Coded) -> Iterator[pa.Table]:
    """``apply_updates`` on whole traces: their nodes, with versions from makers and deleters alone."""
    born = np.where(x.maker < 0, x.born, latest(x.key(x.node_trace, x.maker), x.firing, x.wrote))
    never = np.iinfo(np.int64).max
    wrote = latest(x.deleter, x.firing, x.wrote)
    gone, wrote = x.gone[wrote >= 0], wrote[wrote >= 0]
    dead = np.full(len(x.node), never)
    own, deletion = matches(x.node_key(), gone)
    np.minimum.at(dead, own, wrote[deletion])
    pair, deletion = matches(x.key(x.node_trace[x.below], x.above), gone)
    np.minimum.at(dead, x.below[pair], wrote[deletion])
    there = born >= 0
    out = x.named(x.node_trace[there], node_id=x.node[there], created_by=x.maker[there])
    out = out.append_column("born", pa.array(born[there], pa.int32()))
    yield out.append_column("dead", pa.array(np.where(dead == never, -1, dead)[there], pa.int32(), mask=dead[there] == never))


def apply_updates_packed(runs: Packed) -> DataFrame:
    """``apply_updates`` of traces that lie together: given nodes, then what makers insert and deleters take away."""
    return runs.then(_updated).frame("trace_id string, node_id string, created_by string, born int, dead int")


def as_copy(trace: Trace) -> DataFrame:
    """Nodes under copy semantics: every version has nodes of its own.

    (trace_id, node_id as node@version, struct_id, copied_from: the node one
    version before, null if it is new there).
    """
    versions = trace.structures.select("trace_id", "struct_id", "version_seq")
    # a node is repeated for the versions that show it, so no row is made only to be dropped
    last = versions.groupBy("trace_id").agg(F.max("version_seq").alias("last"))
    until = F.least(F.col("dead") - 1, "last")
    shown = trace.nodes.join(last, "trace_id").where(F.col("born") <= until)
    shown = shown.select(*NODE_KEY, "born", F.explode(F.sequence("born", until)).alias("version_seq")).join(versions, ["trace_id", "version_seq"])
    at = lambda n: F.concat_ws("@", "node_id", F.concat(F.lit("s"), n.cast("string")))
    before = F.when(F.col("version_seq") > F.col("born"), at(F.col("version_seq") - 1))
    return shown.select("trace_id", at(F.col("version_seq")).alias("node_id"), "struct_id", before.alias("copied_from"))


def replicate(nodes: DataFrame, matches: DataFrame, n: int) -> DataFrame:
    """The nodes with n - 1 further copies of each matched subtree, as siblings with ids and paths of their own."""
    tops = matches.select("trace_id", F.col("node_id").alias("top")).distinct()
    chain = nodes.select(*NODE_KEY, F.explode(F.array_append("ancestors", F.col("node_id"))).alias("top"))
    inside = chain.join(tops, ["trace_id", "top"]).join(nodes, NODE_KEY)
    copies = inside.withColumn("c", F.explode(F.sequence(F.lit(2), F.lit(n)))) if n > 1 else inside.withColumn("c", F.lit(0)).limit(0)
    named = lambda x: F.concat(x, F.lit("~"), F.col("c").cast("string"))
    depth = F.array_position(F.array_append("ancestors", F.col("node_id")), F.col("top")).cast("int")
    copies = copies.withColumn("depth", depth)
    parts = {
        "node_id": named(F.col("node_id")),
        "parent_id": F.when(F.col("node_id") == F.col("top"), F.col("parent_id")).otherwise(named(F.col("parent_id"))),
        "path": F.transform("path", lambda x, i: F.when(i == F.col("depth") - 1, x * 1000 + F.col("c")).otherwise(x)),
        "ancestors": F.transform("ancestors", lambda a, i: F.when(i >= F.col("depth") - 1, named(a)).otherwise(a)),
    }
    return nodes.unionByName(copies.select(*[parts[c].alias(c) if c in parts else F.col(c) for c in nodes.columns]))
