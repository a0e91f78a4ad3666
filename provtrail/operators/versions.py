"""Versions of structures: what a run or an invocation read and wrote."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import visible_in
from ..schema import NODE_KEY, Trace

POSITIONED = ["trace_id", "node_id", "struct_id"]


def run_inputs(trace: Trace) -> DataFrame:
    return trace.structures.join(trace.flow_out, ["trace_id", "struct_id"], "left_anti")


def run_outputs(trace: Trace) -> DataFrame:
    return trace.structures.join(trace.flow_in, ["trace_id", "struct_id"], "left_anti")


def visible(trace: Trace, structures: DataFrame) -> DataFrame:
    """Positioned nodes (trace_id, node_id, struct_id, type) of the given structures of a linear flow."""
    at = structures.select("trace_id", "struct_id", "version_seq").distinct()
    return trace.nodes.join(at, "trace_id").where(visible_in(F.col("version_seq"))).select(*POSITIONED, "type")


def visible_branching(trace: Trace, structures: DataFrame) -> DataFrame:
    """The same by the flow graph, for runs whose structures branch.

    A node shows in a structure if its maker lies before it on the flow, none of
    the deleters of itself or its ancestors does, and its ancestors show.
    """
    from ..stores.closure import closure
    from .basic import data_deps

    deps = data_deps(trace.flow_in, trace.flow_out).select("trace_id", "src", "dst")
    before = closure(deps).select("trace_id", F.col("src").alias("earlier"), F.col("dst").alias("struct_id"))
    own = structures.select("trace_id", "struct_id").distinct()
    before = own.select("trace_id", "struct_id", F.col("struct_id").alias("earlier")).unionByName(before.join(own, ["trace_id", "struct_id"], "left_semi").select("trace_id", "struct_id", "earlier"))
    done = before.join(trace.flow_out.withColumnRenamed("struct_id", "earlier"), ["trace_id", "earlier"]).select("trace_id", "struct_id", "inv_id").distinct()
    chain = trace.nodes.select(*NODE_KEY, "type", F.explode(F.array_append("ancestors", F.col("node_id"))).alias("above"))
    made = trace.nodes.select("trace_id", F.col("node_id").alias("above"), "created_by")
    given = made.where("created_by IS NULL").join(own, "trace_id").select("trace_id", "above", "struct_id")
    created = made.join(done.withColumnRenamed("inv_id", "created_by"), ["trace_id", "created_by"]).select("trace_id", "above", "struct_id")
    gone = trace.deletions.join(done, ["trace_id", "inv_id"]).select("trace_id", F.col("node_id").alias("above"), "struct_id").distinct()
    alive = given.unionByName(created).join(gone, ["trace_id", "above", "struct_id"], "left_anti")
    depth = F.size(F.col("ancestors")) + 1
    need = trace.nodes.select(*NODE_KEY, depth.alias("need"))
    shown = chain.join(alive, ["trace_id", "above"]).groupBy(*NODE_KEY, "struct_id", "type").agg(F.count("*").alias("have"))
    return shown.join(need, NODE_KEY).where("have = need").select(*POSITIONED, "type")


def _at(trace: Trace, structures: DataFrame, nodes: DataFrame | None) -> DataFrame:
    shown = visible(trace, structures)
    return shown if nodes is None else shown.join(nodes.select(*NODE_KEY).distinct(), NODE_KEY, "left_semi")


def version_in(trace: Trace, invocations: DataFrame | None = None, nodes: DataFrame | None = None) -> DataFrame:
    """Nodes of the run's input, or of what the invocations read; only the given ones, without descendants, if any are given."""
    if invocations is None:
        return _at(trace, run_inputs(trace), nodes)
    read = trace.flow_in.join(invocations.select("trace_id", "inv_id").distinct(), ["trace_id", "inv_id"], "left_semi")
    return _at(trace, trace.structures.join(read, ["trace_id", "struct_id"], "left_semi"), nodes)


def version_out(trace: Trace, invocations: DataFrame | None = None, nodes: DataFrame | None = None) -> DataFrame:
    """Nodes of the run's output, or of what the invocations wrote; see ``version_in``."""
    if invocations is None:
        return _at(trace, run_outputs(trace), nodes)
    wrote = trace.flow_out.join(invocations.select("trace_id", "inv_id").distinct(), ["trace_id", "inv_id"], "left_semi")
    return _at(trace, trace.structures.join(wrote, ["trace_id", "struct_id"], "left_semi"), nodes)
