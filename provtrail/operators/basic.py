"""The basic model: atomic structures and processes in an acyclic flow graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def data_deps(flow_in: DataFrame, flow_out: DataFrame) -> DataFrame:
    """(trace_id, dst, src): structure dst was made by an invocation that read src."""
    joined = flow_in.withColumnRenamed("struct_id", "src").join(flow_out.withColumnRenamed("struct_id", "dst"), ["trace_id", "inv_id"])
    return joined.select("trace_id", "dst", "src").distinct()


def invocation_deps(flow_in: DataFrame, flow_out: DataFrame) -> DataFrame:
    """(trace_id, later, earlier): later read a structure that earlier wrote."""
    joined = flow_out.withColumnRenamed("inv_id", "earlier").join(flow_in.withColumnRenamed("inv_id", "later"), ["trace_id", "struct_id"])
    return joined.select("trace_id", "later", "earlier").distinct()


def to_standard(flow_in: DataFrame, flow_out: DataFrame) -> dict[str, DataFrame]:
    """The flow in the vocabulary of the artifact and process interchange model."""
    artifacts = flow_in.select("trace_id", F.col("struct_id").alias("artifact")).union(flow_out.select("trace_id", "struct_id")).distinct()
    processes = flow_in.select("trace_id", F.col("inv_id").alias("process")).union(flow_out.select("trace_id", "inv_id")).distinct()
    return {
        "artifact": artifacts,
        "process": processes,
        "used": flow_in.select("trace_id", F.col("inv_id").alias("process"), F.col("struct_id").alias("artifact")),
        "generated_by": flow_out.select("trace_id", F.col("struct_id").alias("artifact"), F.col("inv_id").alias("process")),
        "derived_from": data_deps(flow_in, flow_out).select("trace_id", F.col("dst").alias("artifact"), F.col("src").alias("source")),
        "triggered_by": invocation_deps(flow_in, flow_out).select("trace_id", F.col("later").alias("process"), F.col("earlier").alias("trigger")),
    }


def from_standard(tables: dict[str, DataFrame]) -> tuple[DataFrame, DataFrame]:
    """(flow_in, flow_out) back; the other tables follow from them."""
    flow_in = tables["used"].select("trace_id", F.col("artifact").alias("struct_id"), F.col("process").alias("inv_id"))
    flow_out = tables["generated_by"].select("trace_id", F.col("process").alias("inv_id"), F.col("artifact").alias("struct_id"))
    return flow_in, flow_out
