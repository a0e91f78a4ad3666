"""Small traces and brute force."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from provtrail.schema import TABLES, Trace


def lineage(spark: SparkSession, edges, trace="t") -> DataFrame:
    return spark.createDataFrame([(trace, a, i, b) for a, i, b in edges], TABLES["lineage"])


def trace_of(spark: SparkSession, edges, nodes=(), structures=(), flow_in=(), flow_out=(), deletions=(), params=None) -> Trace:
    """edges: (src, inv, dst); nodes: (id, parent, type, ancestors, created_by, born, dead, attrs)."""
    params = params or {}
    invs = sorted({i for _, i, _ in edges} | {i for _, i in flow_in} | {i for i, _ in flow_out} | set(params))
    rows = {
        "structures": [("t", s, v, "tree") for s, v in structures],
        "invocations": [("t", i, i.split(":")[0], int(i.split(":")[1]) if ":" in i else 1, 1, params.get(i, {})) for i in invs],
        "flow_in": [("t", s, i) for s, i in flow_in],
        "flow_out": [("t", i, s) for i, s in flow_out],
        "nodes": [("t", n, p, k, "leaf", None, at, [int(x) if x.isdigit() else 0 for x in n], an, by, True, born, dead) for n, p, k, an, by, born, dead, at in nodes],
        "deletions": [("t", n, i) for n, i in deletions],
        "lineage": [("t", a, i, b) for a, i, b in edges],
    }
    return Trace(**{k: spark.createDataFrame(v, TABLES[k]) for k, v in rows.items()})


def all_paths(edges):
    """Every path as a list of edges; edges are acyclic."""
    out = [[e] for e in edges]
    todo = list(out)
    while todo:
        path = todo.pop()
        for e in edges:
            if e[0] == path[-1][2]:
                out.append([*path, e])
                todo.append([*path, e])
    return out


def edge_set(df: DataFrame):
    return {(r.src, r.inv_id, r.dst) for r in df.collect()}


def pair_set(df: DataFrame):
    return {(r.src, r.dst) for r in df.collect()}


def node_set(df: DataFrame):
    return {r.node_id for r in df.collect()}
