"""Layered lineage of growing size, from the first events or from all, many traces at once."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..stores.bytrace import Coded, Packed, coded, parts_for
from .io import table

#: Nodes, components, width, sources and sharing group of the measured sizes.
SIZES = {100: (1, 4, 10, 2), 500: (2, 5, 6, 2), 1000: (2, 6, 5, 2), 2000: (3, 6, 4, 2), 3000: (4, 5, 3, 2)}

#: Ranks whose lineage a task makes at a time; a rank has up to 4 edges.
PACKED_RANKS = 30_000


def _steps(ranks: DataFrame, components: int, width: int, sources: int, group: int) -> DataFrame:
    """Lineage rows of traces with nodes ``n<rank>``; ranks: trace_id, r.

    Node of rank r is in component r mod c, at position p in layer l of it. The
    nodes of a group of adjacent positions share an invocation and its sources:
    the ``sources`` nodes that begin at the group's offset in the layer before,
    and go on into earlier layers.
    """
    r = F.col("r")
    place = ranks.select("trace_id", "r", F.pmod(r, F.lit(components)).alias("c"), F.floor(r / components).alias("at"))
    place = place.withColumn("l", F.floor(F.col("at") / width)).withColumn("p", F.pmod("at", F.lit(width)))
    offset = F.floor(F.col("p") / group) * group
    steps = place.where("l > 0").select("*", F.explode(F.sequence(F.lit(0), F.lit(sources - 1))).alias("k"), offset.alias("o"))
    back = F.floor((F.col("o") + F.col("k")) / width)
    steps = steps.withColumn("sl", F.col("l") - 1 - back).withColumn("sp", F.pmod(F.col("o") + F.col("k"), F.lit(width))).where("sl >= 0")
    src = (F.col("sl") * width + F.col("sp")) * components + F.col("c")
    inv = F.concat_ws(".", F.concat(F.lit("f"), F.col("c").cast("string")), F.col("l").cast("string"), F.floor(F.col("o") / group).cast("string"))
    return steps.select("trace_id", _node(src).alias("src"), inv.alias("inv_id"), _node(r).alias("dst"))


def _node(rank: Column) -> Column:
    return F.concat(F.lit("n"), rank.cast("long").cast("string"))


def layered(spark: SparkSession, folder: str, n: int, components: int, width: int, sources: int, group: int) -> DataFrame:
    """Lineage rows of one trace, from the first n events."""
    # event_id counts events from 0, so the first n are read with a filter that reaches the scan
    r = F.col("event_id")
    ranks = table(spark, folder, "events").where(r < n).select(F.lit(f"layered-{n}").alias("trace_id"), r.alias("r"))
    return _steps(ranks, components, width, sources, group)


def _ranks(spark: SparkSession, folder: str, n: int) -> DataFrame:
    """trace_id, r of all events, n to a trace; the last trace has what is left."""
    r = F.col("event_id")
    trace = F.concat(F.lit(f"layered-{n}-"), F.floor(r / n).cast("string"))
    return table(spark, folder, "events").select(trace.alias("trace_id"), F.pmod(r, F.lit(n)).alias("r"))


def whole(spark: SparkSession, folder: str, n: int) -> DataFrame:
    """Lineage rows of all events, cut into traces of n nodes."""
    return _steps(_ranks(spark, folder, n), *SIZES[n])


@dataclass(frozen=True)
class _Layers:
    """Lineage of some traces of ``whole`` from their ranks (trace_id, r), with the sets of ``whole_picked``."""

    n: int

    def __call__(self, ranks: pa.Table) -> Iterator[Coded]:
        components, width, sources, group = SIZES[self.n]
        traces, (trace,) = coded(ranks.column("trace_id"))
        r = np.asarray(ranks.column("r").combine_chunks()).astype(np.int64)
        layers, firings = self.n // (components * width) + 1, -(-width // group)
        made = [f"f{c}.{at}.{k}" for at in range(layers) for c in range(components) for k in range(firings)]
        x = Coded(traces, pa.array([*(f"n{k}" for k in range(self.n)), *made]))
        c, layer, o = r % components, r // components // width, r // components % width // group * group
        for k in range(sources):
            source_layer = layer - 1 - (o + k) // width
            ok = source_layer >= 0
            src = (source_layer * width + (o + k) % width) * components + c
            x.add_edges(trace[ok], src[ok], (self.n + (layer * components + c) * firings + o // group)[ok], r[ok])
        most = np.zeros(len(traces), np.int64)
        np.maximum.at(most, trace, r)
        last = most // components
        x.sets = {name: x.key(np.arange(len(traces)), at * components) for name, at in (("first", 0 * last), ("middle", last // 2), ("last", last))}
        yield x.done()


def packed(spark: SparkSession, folder: str, n: int) -> Packed:
    """The traces of ``whole``, made inside tasks from the events' ranks that lie together by trace: nothing else moves."""
    parts = parts_for(spark, most_edges(spark, folder, n))
    event = F.col("event_id")
    ranks = table(spark, folder, "events").where(event.isNotNull()).select(F.floor(event / n).alias("t"), F.pmod(event, F.lit(n)).alias("r"))
    ranks = ranks.repartition(parts, "t").sortWithinPartitions("t", "r")
    return Packed(ranks.select(F.concat(F.lit(f"layered-{n}-"), F.col("t").cast("string")).alias("trace_id"), "r"), chunk=PACKED_RANKS).then(_Layers(n))


def most_edges(spark: SparkSession, folder: str, n: int) -> int:
    """How many edges ``whole`` has at most, from the number of events; a trace has at most n times ``sources``."""
    return table(spark, folder, "events").count() * SIZES[n][2]


def whole_picked(spark: SparkSession, folder: str, n: int) -> dict[str, DataFrame]:
    """first, middle, last (trace_id, node_id): as ``picked``, for each trace of ``whole`` by the nodes it has."""
    components = SIZES[n][0]
    last = _ranks(spark, folder, n).groupBy("trace_id").agg(F.floor(F.max("r") / components).alias("last"))
    at = {"first": F.lit(0), "middle": F.floor(F.col("last") / 2) * components, "last": F.col("last") * components}
    return {k: last.select("trace_id", _node(v).alias("node_id")) for k, v in at.items()}


def sized(spark: SparkSession, folder: str, n: int) -> DataFrame:
    return layered(spark, folder, n, *SIZES[n])


def picked(n: int) -> tuple[str, str, str]:
    """(first-layer, middle, last-layer node) of one component."""
    components, width = SIZES[n][:2]
    last = (n - 1) // components
    middle = last // 2
    return "n0", f"n{middle * components}", f"n{last * components}"
