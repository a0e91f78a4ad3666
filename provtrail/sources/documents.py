"""Documents as nodes that depend on their lines; copies share dependency sets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .io import table


def document_lines(spark: SparkSession, folder: str) -> DataFrame:
    """Pairs (trace_id, src line hash, dst document), each once."""
    docs = table(spark, folder, "documents").select("doc_id", F.explode(F.split(F.coalesce("text", F.lit("")), "\n", -1)).alias("line"))
    return docs.select(F.lit("documents").alias("trace_id"), F.md5("line").alias("src"), F.concat(F.lit("d"), F.col("doc_id").cast("string")).alias("dst")).distinct()
