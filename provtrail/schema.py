"""The unified trace: flow between structures, nesting of nodes, and lineage.

All tables carry ``trace_id``; local ids are unique inside a trace, and every key
starts with the trace, so work on many traces is one set of joins.

Ids are not null (``KEYS``); ``check.null_ids`` finds rows that break this, which
joins leave out. Repeated rows of lineage count once wherever edges are a result.
Empty tables give empty results.
"""

from __future__ import annotations

from dataclasses import dataclass, fields, replace

from pyspark.sql import DataFrame

TRACE, NODE_KEY = "trace_id", ["trace_id", "node_id"]
EDGE = ["trace_id", "src", "inv_id", "dst"]

#: DDL of each table. ``born`` and ``dead`` are the first version that shows a node
#: and the first that no longer does (null: none), in the order of ``version_seq``.
TABLES = {
    "structures": "trace_id string, struct_id string, version_seq int, kind string",
    "invocations": "trace_id string, inv_id string, actor string, ordinal int, stage int, params map<string,string>",
    "flow_in": "trace_id string, struct_id string, inv_id string",
    "flow_out": "trace_id string, inv_id string, struct_id string",
    "nodes": "trace_id string, node_id string, parent_id string, type string, kind string, value string,"
    " attrs map<string,string>, path array<int>, ancestors array<string>, created_by string, is_leaf boolean, born int, dead int",
    "deletions": "trace_id string, node_id string, inv_id string",
    "lineage": "trace_id string, src string, inv_id string, dst string",
}


#: Columns of each table that are never null.
KEYS = {
    "structures": ["trace_id", "struct_id", "version_seq"],
    "invocations": ["trace_id", "inv_id", "actor"],
    "flow_in": ["trace_id", "struct_id", "inv_id"],
    "flow_out": ["trace_id", "inv_id", "struct_id"],
    "nodes": ["trace_id", "node_id", "type", "ancestors", "born"],
    "deletions": ["trace_id", "node_id", "inv_id"],
    "lineage": ["trace_id", "src", "inv_id", "dst"],
}


@dataclass(frozen=True)
class Trace:
    """Tables of one or many traces; ``lineage.dst`` was derived from ``lineage.src`` by ``inv_id``."""

    structures: DataFrame
    invocations: DataFrame
    flow_in: DataFrame
    flow_out: DataFrame
    nodes: DataFrame
    deletions: DataFrame
    lineage: DataFrame

    def with_(self, **tables: DataFrame) -> Trace:
        return replace(self, **tables)

    def tables(self) -> dict[str, DataFrame]:
        return {f.name: getattr(self, f.name) for f in fields(self)}

    def only(self, traces: DataFrame) -> Trace:
        """The traces whose ids are in column trace_id of ``traces``."""
        ids = traces.select(TRACE).distinct()
        return Trace(**{k: t.join(ids, TRACE, "left_semi") for k, t in self.tables().items()})
