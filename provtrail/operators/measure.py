"""Measures: time, storage, size and correctness."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..schema import Trace
from ..sources.io import cut, dropped
from ..stores.bytrace import by_trace, coded, keyed
from ..stores.closure import closure
from ..stores.plain import WALKED_PAIRS, sizes_of

PAIR = ["trace_id", "src", "dst"]


def response_time(run: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median seconds of warm runs that make all rows of the result; one more run comes first."""
    took = []
    for _ in range(repeats + 1):
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return float(np.median(took[1:]))


def storage_rows(spark: SparkSession, tables: dict[str, DataFrame]) -> DataFrame:
    """(name, n_rows) of the tables of a store."""
    parts = [rows.agg(F.count("*").alias("n_rows")).select(F.lit(name).alias("name"), "n_rows") for name, rows in tables.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def storage_bytes(spark: SparkSession, folder: str) -> int:
    """Bytes of the files below a folder of any file system Spark reads."""
    jvm = spark._jvm
    path = jvm.org.apache.hadoop.fs.Path(folder)
    return int(path.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength())


def _longest(table: pa.Table) -> Iterator[pa.Table]:
    """Layer by layer over some whole traces; nodes on cycles never come up."""
    traces, (trace,) = coded(table.column("trace_id"))
    names, (src, dst) = coded(table.column("src"), table.column("dst"))
    nodes, code = np.unique(np.r_[keyed(trace, src, len(names)), keyed(trace, dst, len(names))], return_inverse=True)
    src, dst = np.split(code, 2)
    order = np.argsort(src, kind="stable")
    to, start = dst[order], np.searchsorted(src[order], np.arange(len(nodes) + 1))
    left = np.bincount(dst, minlength=len(nodes))
    best, layer, now = np.zeros(len(traces), np.int64), 0, np.flatnonzero(left == 0)
    while len(now):
        best[nodes[now] // len(names)] = layer
        sizes = start[now + 1] - start[now]
        at = np.repeat(start[now] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
        hit, n = np.unique(to[at], return_counts=True)
        left[hit] -= n
        now, layer = hit[left[hit] == 0], layer + 1
    yield pa.table({"trace_id": traces, "longest": pa.array(best)})


def _peeled(pairs: DataFrame) -> DataFrame:
    """The same for giant traces, a layer of nodes without sources in each round."""
    pairs, layer, rounds = cut(pairs, "peel"), 0, []
    while not pairs.isEmpty():
        inner = pairs.select("trace_id", F.col("dst").alias("src")).distinct()
        left = cut(pairs.join(inner, ["trace_id", "src"], "left_semi"), "peel")
        layer += 1
        rounds.append(cut(pairs.select("trace_id").distinct().withColumn("longest", F.lit(layer).cast("long")), "layers"))
        if left.count() == pairs.count():
            break  # a cycle
        dropped(pairs)
        pairs = left
    return reduce(DataFrame.unionByName, rounds).groupBy("trace_id").agg(F.max("longest").alias("longest"))


def longest_path(pairs: DataFrame, most: int = WALKED_PAIRS) -> DataFrame:
    """(trace_id, longest) in edges of acyclic pairs; traces of more than ``most`` pairs in rounds over all of them."""
    pairs = pairs.select(*PAIR).distinct()
    sizes = sizes_of(pairs, most)
    if sizes.giant is None:
        return by_trace(pairs, sizes.total, _longest, "trace_id string, longest long")
    small = by_trace(pairs.join(sizes.giant, "trace_id", "left_anti"), sizes.total, _longest, "trace_id string, longest long")
    return small.unionByName(_peeled(pairs.join(sizes.giant, "trace_id", "left_semi")))


def trace_stats(lineage: DataFrame) -> DataFrame:
    """(trace_id, nodes, immediate, transitive, longest); a dependency is a distinct pair of nodes."""
    pairs = lineage.select(*PAIR).distinct()
    nodes = pairs.select("trace_id", F.explode(F.array("src", "dst")).alias("n")).distinct().groupBy("trace_id").agg(F.count("*").alias("nodes"))
    immediate = pairs.groupBy("trace_id").agg(F.count("*").alias("immediate"))
    transitive = closure(pairs).groupBy("trace_id").agg(F.count("*").alias("transitive"))
    return nodes.join(immediate, "trace_id").join(transitive, "trace_id").join(longest_path(pairs), "trace_id")


def growth(sizes: list[float], seconds: list[float]) -> dict[str, float]:
    """Slope and intercept of a line, the share of variance it leaves, and the exponent of a power law."""
    x, y = np.array(sizes, float), np.array(seconds, float)
    slope, intercept = np.polyfit(x, y, 1)
    rest = y - (slope * x + intercept)
    spread = ((y - y.mean()) ** 2).sum()
    power = np.polyfit(np.log(x), np.log(y), 1)[0] if (x > 0).all() and (y > 0).all() else float("nan")
    return {"slope": float(slope), "intercept": float(intercept), "unexplained": float((rest**2).sum() / spread) if spread else 0.0, "power": float(power)}


def dependency_quality(told: DataFrame, true: DataFrame) -> DataFrame:
    """Over all traces: pairs told, true, right, missing and spurious, with precision and recall."""
    told, true = (x.select(*PAIR).distinct() for x in (told, true))
    both = told.withColumn("told", F.lit(1)).join(true.withColumn("true", F.lit(1)), PAIR, "full_outer")
    counts = both.agg(
        F.count("told").alias("n_told"), F.count("true").alias("n_true"), F.count(F.when(F.col("told").isNotNull() & F.col("true").isNotNull(), 1)).alias("n_right")
    )
    return counts.withColumns({"n_missing": F.col("n_true") - F.col("n_right"), "n_spurious": F.col("n_told") - F.col("n_right")}).withColumns(
        {"precision": F.col("n_right") / F.col("n_told"), "recall": F.col("n_right") / F.col("n_true")}
    )


def conciseness(spark: SparkSession, texts: dict[str, tuple[str, str]]) -> DataFrame:
    """(name, n_text, n_storage, ratio): characters of a query in the language and against the tables."""
    rows = spark.createDataFrame([(k, a, b) for k, (a, b) in texts.items()], "name string, a string, b string")
    n_text, n_storage = F.char_length("a"), F.char_length("b")
    return rows.select("name", n_text.alias("n_text"), n_storage.alias("n_storage"), (n_storage / n_text).alias("ratio"))


def conciseness_of_runs(runs: DataFrame, texts: dict[str, tuple[str, str]]) -> DataFrame:
    """(name, n_runs, n_text, n_storage, ratio): characters of queries over all runs; runs: k and m, as the texts name them in braces."""
    spark = runs.sparkSession
    rows = spark.createDataFrame([(name, a, b) for name, (a, b) in texts.items()], "name string, a string, b string")
    # texts of equal runs are equally long
    runs = runs.groupBy("k", "m").agg(F.count("*").alias("n"))

    def chars(column: str) -> Column:
        filled = F.replace(F.replace(column, F.lit("{k}"), F.col("k").cast("string")), F.lit("{m}"), F.col("m"))
        return F.sum(F.col("n") * F.char_length(filled))

    out = runs.crossJoin(F.broadcast(rows)).groupBy("name").agg(F.sum("n").alias("n_runs"), chars("a").alias("n_text"), chars("b").alias("n_storage"))
    return out.withColumn("ratio", F.col("n_storage") / F.col("n_text"))


def semantics_storage(trace: Trace) -> DataFrame:
    """(semantics, n_nodes): nodes that versions share, against nodes of their own for every version."""
    from .baseline import version_sizes

    update = trace.nodes.agg(F.count("*").alias("n_nodes")).select(F.lit("update").alias("semantics"), "n_nodes")
    copy = version_sizes(trace).agg(F.sum("n_nodes").alias("n_nodes")).select(F.lit("copy").alias("semantics"), "n_nodes")
    return update.unionByName(copy)


def most_used(lineage: DataFrame, k: int) -> DataFrame:
    """The k sources of each trace with the most targets."""
    used = lineage.groupBy("trace_id", "src").agg(F.count_distinct("dst").alias("n_targets"))
    rank = F.row_number().over(Window.partitionBy("trace_id").orderBy(F.desc("n_targets"), "src"))
    return used.withColumn("rank", rank).where(F.col("rank") <= k)
