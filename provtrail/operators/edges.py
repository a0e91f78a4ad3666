"""Operators on lineage results, which are sets of edges and stay queryable."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import EDGE, NODE_KEY, Trace
from ..sources.io import cut


def nodes_of(edges: DataFrame) -> DataFrame:
    return edges.select("trace_id", F.explode(F.array("src", "dst")).alias("node_id")).distinct()


def sources(edges: DataFrame) -> DataFrame:
    """Nodes with no edge into them in this set."""
    out = edges.select("trace_id", F.col("src").alias("node_id")).distinct()
    return out.join(edges.select("trace_id", F.col("dst").alias("node_id")), NODE_KEY, "left_anti")


def sinks(edges: DataFrame) -> DataFrame:
    """Nodes with no edge out of them in this set."""
    out = edges.select("trace_id", F.col("dst").alias("node_id")).distinct()
    return out.join(edges.select("trace_id", F.col("src").alias("node_id")), NODE_KEY, "left_anti")


def invocations_of(edges: DataFrame) -> DataFrame:
    return edges.select("trace_id", "inv_id").distinct()


def actors(edges: DataFrame, trace: Trace) -> DataFrame:
    return edges.join(trace.invocations, ["trace_id", "inv_id"]).select("trace_id", "actor").distinct()


def invocations(trace: Trace, actor: str, **params: str) -> DataFrame:
    """Invocations of an actor, or ``actor:ordinal``, with the given parameter values. Case of the actor doesn't matter."""
    name, _, ordinal = actor.partition(":")
    rows = trace.invocations.where(F.lower("actor") == name.lower())
    if ordinal:
        rows = rows.where(F.col("ordinal") == int(ordinal))
    for key, value in params.items():
        rows = rows.where(F.try_element_at("params", F.lit(key)) == value)
    return rows.select("trace_id", "inv_id")


def type_of(nodes: DataFrame, trace: Trace) -> DataFrame:
    return trace.nodes.join(nodes.select(*NODE_KEY).distinct(), NODE_KEY, "left_semi").select(*NODE_KEY, "type")


def minus(a: DataFrame, b: DataFrame) -> DataFrame:
    """Nodes of a that are not in b, positions aside."""
    return a.select(*NODE_KEY).distinct().join(b.select(*NODE_KEY), NODE_KEY, "left_anti")


def data_graph(edges: DataFrame) -> DataFrame:
    return edges.select("trace_id", "src", "dst").distinct()


def invocation_graph(edges: DataFrame) -> DataFrame:
    """(trace_id, earlier, later): later used what earlier made, within this set."""
    made = edges.select("trace_id", F.col("dst").alias("node_id"), F.col("inv_id").alias("earlier")).distinct()
    used = edges.select("trace_id", F.col("src").alias("node_id"), F.col("inv_id").alias("later")).distinct()
    return made.join(used, NODE_KEY).select("trace_id", "earlier", "later").distinct()


def paths(edges: DataFrame, longest: int | None = None) -> DataFrame:
    """(trace_id, nodes, invs) of every path of one edge or more, up to ``longest`` if that is given.

    Their number can be exponential, so this is for small results. A node is
    visited once on a path, so cycles end.
    """
    edges = edges.select(*EDGE).distinct()
    now = edges.where("src <> dst").select("trace_id", F.array("src", "dst").alias("nodes"), F.array("inv_id").alias("invs"))
    out, n = now, 1
    while longest is None or n < longest:
        now = now.withColumn("src", F.element_at("nodes", -1)).join(edges, ["trace_id", "src"]).where(~F.array_contains("nodes", F.col("dst")))
        now = cut(now.select("trace_id", F.array_append("nodes", F.col("dst")).alias("nodes"), F.array_append("invs", F.col("inv_id")).alias("invs")), "paths")
        if now.isEmpty():
            break
        out, n = out.unionByName(now), n + 1
    return out


def catalog(trace: Trace) -> DataFrame:
    """What ran and what there was: (what, name, n) with actors and node types, over all traces."""
    actors_ = trace.invocations.groupBy(F.col("actor").alias("name")).agg(F.count("*").alias("n")).select(F.lit("actor").alias("what"), "name", "n")
    types = trace.nodes.groupBy(F.col("type").alias("name")).agg(F.count("*").alias("n")).select(F.lit("type").alias("what"), "name", "n")
    return actors_.unionByName(types)


def report(edges: DataFrame, trace: Trace) -> DataFrame:
    """Edges by actor and stage, with subtotals (null: all)."""
    return edges.join(trace.invocations, ["trace_id", "inv_id"]).cube("actor", "stage").agg(F.count("*").alias("n_edges"))
