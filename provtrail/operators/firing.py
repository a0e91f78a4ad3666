"""The multi-invocation model: a process fires many times over a stream of tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import local_id


def actor_of(invocations: DataFrame) -> DataFrame:
    return invocations.select("trace_id", "inv_id", "actor")


def invocations_of(invocations: DataFrame) -> DataFrame:
    """For each actor of a trace how many firings it had, with the first and last ordinal; the members stay rows of ``actor_of``."""
    return invocations.groupBy("trace_id", "actor").agg(F.count("*").alias("n"), F.min("ordinal").alias("first"), F.max("ordinal").alias("last"))


def firings(df: DataFrame, key: str, order: str, actor: str, token: str, memory: int | None = 0) -> DataFrame:
    """Lineage of a stream whose every row is a firing of its actor: (trace_id, src, inv_id, dst).

    A firing reads its own token and the ``memory`` tokens before it of the same
    key and actor: 0 is stateless, None remembers all, which grows with the
    square of a key's tokens by definition.
    """
    w = Window.partitionBy(key, actor).orderBy(order)
    low = Window.unboundedPreceding if memory is None else -memory
    seen = df.select(F.col(key).cast("string").alias("trace_id"), F.col(actor).alias("actor"), F.col(token).alias("token"), F.row_number().over(w).alias("ordinal"), F.collect_list(token).over(w.rowsBetween(low, 0)).alias("seen"))
    inv = local_id(F.col("actor"), "ordinal")
    return seen.select("trace_id", inv.alias("inv_id"), "token", F.explode("seen").alias("from")).select(
        "trace_id", local_id("in", "from").alias("src"), "inv_id", local_id("out", "token").alias("dst")
    )
