"""Conversations: each assistant turn is a firing over the turns before it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import local_id
from .io import table


def conversation_edges(spark: SparkSession, folder: str, memory: str = "all") -> DataFrame:
    """Lineage rows; ``memory`` is ``all`` earlier turns or ``last``, the previous one."""
    turns = table(spark, folder, "conversations").select("conv_id", "turn", "role")
    w = Window.partitionBy("conv_id").orderBy("turn")
    if memory == "all":
        seen = F.collect_list("turn").over(w.rowsBetween(Window.unboundedPreceding, -1))
    else:
        seen = F.array_compact(F.array(F.lag("turn").over(w)))
    turns = turns.withColumn("seen", seen).where("role = 'assistant'")
    return turns.select(F.col("conv_id").cast("string").alias("trace_id"), F.explode("seen").alias("from"), "turn").select(
        "trace_id", local_id("turn", "from").alias("src"), local_id("assistant", "turn").alias("inv_id"), local_id("turn", "turn").alias("dst")
    )
