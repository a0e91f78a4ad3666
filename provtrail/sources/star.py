"""Region, nation, customer and order as one deep collection."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import local_id, string_map
from ..schema import TABLES
from .io import table


def star_nodes(spark: SparkSession, folder: str) -> DataFrame:
    """Nodes of the tree world / region / nation / customer / order."""
    levels = [
        table(spark, folder, "region").select(F.col("r_regionkey").alias("id"), F.lit(None).cast("bigint").alias("up"), string_map(name=F.col("r_name")).alias("attrs")),
        table(spark, folder, "nation").select(F.col("n_nationkey").alias("id"), F.col("n_regionkey").cast("bigint").alias("up"), string_map(name=F.col("n_name")).alias("attrs")),
        table(spark, folder, "customer").select(F.col("c_custkey").alias("id"), F.col("c_nationkey").cast("bigint").alias("up"), string_map(segment=F.col("c_mktsegment")).alias("attrs")),
        table(spark, folder, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_custkey").alias("up"), string_map(status=F.col("o_orderstatus")).alias("attrs")),
    ]
    kinds = ["region", "nation", "customer", "order"]
    none = F.lit(None).cast("string")
    world = spark.range(1).select(F.lit("world:0").alias("node_id"), none.alias("parent_id"), F.lit("world").alias("type"), string_map().alias("attrs"), F.array(F.lit(0)).alias("path"), F.array().cast("array<string>").alias("ancestors"), F.lit(False).alias("is_leaf"))
    above = world.select(F.lit(None).cast("bigint").alias("up"), F.col("node_id").alias("parent_id"), "path", "ancestors")
    out = world
    for k, (kind, rows) in enumerate(zip(kinds, levels, strict=True)):
        joined = rows.crossJoin(F.broadcast(above.drop("up"))) if k == 0 else rows.join(above, "up")  # one row, the root, above the first level
        made = joined.select(
            local_id(kind, "id").alias("node_id"), "parent_id", F.lit(kind).alias("type"), "attrs",
            F.concat("path", F.array(F.col("id").cast("int"))).alias("path"), F.concat("ancestors", F.array("parent_id")).alias("ancestors"),
            F.lit(k == len(kinds) - 1).alias("is_leaf"), F.col("id").cast("bigint").alias("up"),
        )
        out = out.unionByName(made.drop("up"))
        above = made.select("up", F.col("node_id").alias("parent_id"), "path", "ancestors")
    out = out.select(F.lit("star").alias("trace_id"), "*", F.when(F.col("is_leaf"), "leaf").otherwise("collection").alias("kind"), none.alias("value"), none.alias("created_by"), F.lit(1).alias("born"), F.lit(None).cast("int").alias("dead"))
    return out.to(spark.createDataFrame([], TABLES["nodes"]).schema)
