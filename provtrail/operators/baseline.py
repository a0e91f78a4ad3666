"""Coarse models of dependency, to compare with fine-grained lineage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import visible_in
from ..schema import Trace
from .basic import data_deps

PAIR = ["trace_id", "src", "dst"]


def coarse_structures(trace: Trace) -> DataFrame:
    """Every version depends wholly on the one before: pairs of structures."""
    return data_deps(trace.flow_in, trace.flow_out).select(*PAIR)


def version_sizes(trace: Trace) -> DataFrame:
    """(trace_id, struct_id, version_seq, n_nodes) without making a row for each node of each version."""
    last = trace.structures.groupBy("trace_id").agg(F.max("version_seq").alias("last"))
    end = F.coalesce(F.col("dead"), F.col("last") + 1)
    steps = trace.nodes.join(last, "trace_id").where(F.col("born") < end).select("trace_id", F.explode(F.array(F.struct(F.col("born").alias("version_seq"), F.lit(1).alias("n")), F.struct(end.alias("version_seq"), F.lit(-1).alias("n")))).alias("s"))
    change = steps.groupBy("trace_id", "s.version_seq").agg(F.sum("s.n").alias("n"))
    from pyspark.sql import Window

    total = F.sum(F.coalesce("n", F.lit(0))).over(Window.partitionBy("trace_id").orderBy("version_seq"))
    return trace.structures.join(change, ["trace_id", "version_seq"], "left").select("trace_id", "struct_id", "version_seq", total.alias("n_nodes"))


def blanket_counts(trace: Trace) -> DataFrame:
    """(trace_id, n_pairs): if every element of a version depended on every element of the version before."""
    sizes = version_sizes(trace).select("trace_id", "struct_id", "n_nodes")
    flow = coarse_structures(trace)
    into = sizes.withColumnRenamed("struct_id", "src").withColumnRenamed("n_nodes", "n_src")
    out = sizes.withColumnRenamed("struct_id", "dst").withColumnRenamed("n_nodes", "n_dst")
    joined = flow.join(into, ["trace_id", "src"]).join(out, ["trace_id", "dst"])
    return joined.groupBy("trace_id").agg(F.sum(F.col("n_src") * F.col("n_dst")).alias("n_pairs"))


def blanket_elements(trace: Trace) -> DataFrame:
    """The pairs themselves, for small traces: (trace_id, src, dst) of nodes, each once."""
    shown = trace.nodes.join(trace.structures, "trace_id").where(visible_in(F.col("version_seq"))).select("trace_id", "struct_id", "node_id")
    flow = coarse_structures(trace).withColumnRenamed("src", "struct_in").withColumnRenamed("dst", "struct_out")
    into = shown.select("trace_id", F.col("struct_id").alias("struct_in"), F.col("node_id").alias("src"))
    out = shown.select("trace_id", F.col("struct_id").alias("struct_out"), F.col("node_id").alias("dst"))
    return flow.join(into, ["trace_id", "struct_in"]).join(out, ["trace_id", "struct_out"]).where("src <> dst").select(*PAIR).distinct()


def transformer(trace: Trace) -> DataFrame:
    """All nodes an invocation's input shows are sources of all nodes it made."""
    read = trace.flow_in.join(trace.structures, ["trace_id", "struct_id"]).select("trace_id", "inv_id", "version_seq")
    made = trace.nodes.select("trace_id", F.col("node_id").alias("dst"), F.col("created_by").alias("inv_id")).join(read, ["trace_id", "inv_id"])
    shown = trace.nodes.select("trace_id", F.col("node_id").alias("src"), "born", "dead")
    return made.join(shown, "trace_id").where(visible_in(F.col("version_seq"))).select(*PAIR).distinct()


def transformer_counts(trace: Trace) -> DataFrame:
    """(trace_id, n_pairs) of the same without making them: sizes of versions read times nodes made."""
    sizes = version_sizes(trace).select("trace_id", "struct_id", "n_nodes")
    read = trace.flow_in.join(sizes, ["trace_id", "struct_id"])
    made = trace.nodes.where("created_by IS NOT NULL").groupBy("trace_id", F.col("created_by").alias("inv_id")).agg(F.count("*").alias("n_made"))
    return read.join(made, ["trace_id", "inv_id"]).groupBy("trace_id").agg(F.sum(F.col("n_nodes") * F.col("n_made")).alias("n_pairs"))


def hardwired(spark: SparkSession, images: int, slices: int) -> DataFrame:
    """(design, actors, wires) of a workflow that names each image and slice, and of one that works on collections.

    Hardwired: two actors for each image, one to average, two for each slice; a wire
    follows each of these but the last, and each image has one from its source.
    The other has a reader, a replicator and the five actors in a row.
    """
    n = spark.range(1).select(F.lit(images).alias("i"), F.lit(slices).alias("s"))
    own = n.select(F.lit("hardwired").alias("design"), (2 * F.col("i") + 1 + 2 * F.col("s")).cast("long").alias("actors"), (3 * F.col("i") + 2 * F.col("s")).cast("long").alias("wires"))
    return own.unionByName(n.select(F.lit("collections").alias("design"), F.lit(7).cast("long").alias("actors"), F.lit(6).cast("long").alias("wires")))


def hardwired_runs(runs: DataFrame, slices: int) -> DataFrame:
    """(trace_id, design, actors, wires): the designs of ``hardwired`` for each run (trace_id, k) of k lines, a line taking the place of an image."""
    own = runs.select("trace_id", F.lit("hardwired").alias("design"), (2 * F.col("k") + 1 + 2 * slices).cast("long").alias("actors"), (3 * F.col("k") + 2 * slices).cast("long").alias("wires"))
    return own.unionByName(runs.select("trace_id", F.lit("collections").alias("design"), F.lit(7).cast("long").alias("actors"), F.lit(6).cast("long").alias("wires")))
