"""Token streams, where each event is a firing of the actor named by its type, and traces that branch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import local_id, string_map
from ..operators.firing import firings
from ..schema import TABLES, Trace
from .io import cut, table


def event_stream(spark: SparkSession, folder: str, memory: int | None = 0) -> DataFrame:
    """In-edges (trace_id user, src token, inv_id, dst) with firings that remember ``memory`` earlier inputs, or all."""
    return firings(table(spark, folder, "events"), key="user_id", order="event_id", actor="event_type", token="event_id", memory=memory)


def event_forks(spark: SparkSession, folder: str) -> Trace:
    """A trace for each user: event e<n> derives from the user's event before it, and from the one of its own type before it.

    Paths fork and meet, with invocations in any order, so trails differ that agree
    on the order runs. The traces have no versions.
    """
    user, kind = Window.partitionBy("user_id").orderBy("event_id"), Window.partitionBy("user_id", "event_type").orderBy("event_id")
    rows = table(spark, folder, "events").select("user_id", "event_id", "event_type")
    rows = rows.withColumn("o", F.row_number().over(user)).withColumn("j", F.row_number().over(kind)).withColumn("same", F.lag("o").over(kind))
    rows = cut(rows.select(F.col("user_id").cast("string").alias("trace_id"), "event_type", "o", "j", "same"), "events")
    node = lambda n: F.concat(F.lit("e"), n.cast("string"))
    inv, none = local_id(F.col("event_type"), "j"), F.lit(None).cast("string")
    sources = F.array_distinct(F.array_compact(F.array(F.when(F.col("o") > 1, F.col("o") - 1), F.col("same"))))
    tables = {name: spark.createDataFrame([], ddl) for name, ddl in TABLES.items()}
    tables["lineage"] = rows.select("trace_id", "o", inv.alias("inv_id"), F.explode(sources).alias("s")).select("trace_id", node(F.col("s")).alias("src"), "inv_id", node(F.col("o")).alias("dst"))
    tables["invocations"] = rows.select("trace_id", inv.alias("inv_id"), F.col("event_type").alias("actor"), F.col("j").alias("ordinal"), F.col("o").alias("stage"), string_map().alias("params"))
    tables["nodes"] = rows.select(
        "trace_id", node(F.col("o")).alias("node_id"), none.alias("parent_id"), F.lit("event").alias("type"), F.lit("leaf").alias("kind"), none.alias("value"), string_map(of=F.col("event_type")).alias("attrs"),
        F.array("o").alias("path"), F.array().cast("array<string>").alias("ancestors"), inv.alias("created_by"), F.lit(True).alias("is_leaf"), F.col("o").alias("born"), F.lit(None).cast("int").alias("dead"),
    )
    return Trace(**tables)
