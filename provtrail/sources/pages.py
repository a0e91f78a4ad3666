"""Web pages as nested documents: parse, strip, extract, digest."""

from __future__ import annotations

from collections.abc import Iterator
from html.parser import HTMLParser

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import local_id, string_map
from ..schema import TABLES, Trace
from .io import table

#: Elements without content, and those that ``strip`` deletes.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
STRIPPED = ["script", "style", "nav", "footer"]


class _Tree(HTMLParser):
    """Elements in document order; tolerant of missing and stray end tags. Scripts and styles are text."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.rows: list[dict] = []
        self.open: list[int] = []
        self.children: dict[int, int] = {}

    def handle_starttag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        up = self.open[-1] if self.open else -1
        self.children[up] = self.children.get(up, 0) + 1
        path = (self.rows[up]["path"] if up >= 0 else []) + [self.children[up]]
        above = [self.rows[k]["node_id"] for k in self.open]
        self.rows.append({"node_id": f"{tag}:{len(self.rows) + 1}", "parent_id": above[-1] if above else None, "type": tag, "text": [], "attrs": {k: v or "" for k, v in attrs}, "path": path, "ancestors": above})
        if tag not in VOID:
            self.open.append(len(self.rows) - 1)

    def handle_endtag(self, tag: str) -> None:
        for k in range(len(self.open) - 1, -1, -1):
            if self.rows[self.open[k]]["type"] == tag:
                del self.open[k:]
                return

    def handle_data(self, data: str) -> None:
        if self.open:
            self.rows[self.open[-1]]["text"].append(data)


def parse_pages(pages: DataFrame) -> DataFrame:
    """Input nodes of each page; a null page has none."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            out = []
            for page, html in zip(pdf["trace_id"], pdf["html"], strict=True):
                tree = _Tree()
                tree.feed(html or "")
                tree.close()
                out += [(page, r["node_id"], r["parent_id"], r["type"], "".join(r["text"]), r["attrs"], r["path"], r["ancestors"]) for r in tree.rows]
            yield pd.DataFrame(out, columns=["trace_id", "node_id", "parent_id", "type", "value", "attrs", "path", "ancestors"])

    rows = pages.select(F.col("page_id").cast("string").alias("trace_id"), "html")
    return rows.mapInPandas(run, "trace_id string, node_id string, parent_id string, type string, value string, attrs map<string,string>, path array<int>, ancestors array<string>")


def page_runs(spark: SparkSession, folder: str) -> Trace:
    """``strip`` deletes scripts, styles, navigation and footers; ``extract`` adds a block for each paragraph that is left; ``digest`` adds one node from all blocks."""
    none = F.lit(None).cast("string")
    parsed = parse_pages(table(spark, folder, "pages"))
    gone_type = F.col("type").isin(*STRIPPED)
    gone = gone_type | F.exists("ancestors", lambda a: F.split_part(a, F.lit(":"), F.lit(1)).isin(*STRIPPED))
    given = parsed.withColumn("dead", F.when(gone, F.lit(2))).withColumn("born", F.lit(1)).withColumn("created_by", none)
    paragraphs = given.where("type = 'p' AND dead IS NULL")
    number = F.split_part("node_id", F.lit(":"), F.lit(2))
    blocks = paragraphs.select(
        "trace_id", local_id("block", number).alias("node_id"), F.col("node_id").alias("parent_id"), F.lit("block").alias("type"), "value", string_map().alias("attrs"),
        F.concat("path", F.array(F.lit(0))).alias("path"), F.concat("ancestors", F.array("node_id")).alias("ancestors"), F.lit(None).cast("int").alias("dead"), F.lit(3).alias("born"), local_id("extract", number).alias("created_by"),
    )
    digests = blocks.select("trace_id").distinct().select(
        "trace_id", F.lit("digest:1").alias("node_id"), none.alias("parent_id"), F.lit("digest").alias("type"), none.alias("value"), string_map().alias("attrs"),
        F.array(F.lit(0)).alias("path"), F.array().cast("array<string>").alias("ancestors"), F.lit(None).cast("int").alias("dead"), F.lit(4).alias("born"), F.lit("digest:1").alias("created_by"),
    )
    leaf = F.col("type").isin("block", "digest")
    nodes = given.unionByName(blocks).unionByName(digests).withColumn("kind", F.lit("element")).withColumn("is_leaf", leaf)
    inv = lambda rows, name, actor, stage: rows.select("trace_id", name.alias("inv_id"), F.lit(actor).alias("actor"), F.split_part(name, F.lit(":"), F.lit(2)).cast("int").alias("ordinal"), F.lit(stage).alias("stage"), string_map().alias("params"))
    pages = given.select("trace_id").distinct()
    invocations = inv(pages, F.lit("strip:1"), "strip", 1).unionByName(inv(blocks, F.col("created_by"), "extract", 2)).unionByName(inv(digests, F.lit("digest:1"), "digest", 3))
    lineage = blocks.select("trace_id", F.col("parent_id").alias("src"), F.col("created_by").alias("inv_id"), F.col("node_id").alias("dst"))
    lineage = lineage.unionByName(blocks.select("trace_id", F.col("node_id").alias("src"), F.lit("digest:1").alias("inv_id"), F.lit("digest:1").alias("dst")))
    name = lambda n: F.concat(F.lit("s"), n.cast("string"))
    last = pages.join(digests.select("trace_id", F.lit(4).alias("last")), "trace_id", "left")
    versions = last.select("trace_id", F.explode(F.sequence(F.lit(1), F.coalesce("last", F.lit(2)))).alias("version_seq"))
    structures = versions.select("trace_id", name(F.col("version_seq")).alias("struct_id"), "version_seq", F.lit("tree").alias("kind"))
    flow_in = invocations.select("trace_id", name(F.col("stage")).alias("struct_id"), "inv_id")
    flow_out = invocations.select("trace_id", "inv_id", name(F.col("stage") + 1).alias("struct_id"))
    deletions = given.where(gone_type).select("trace_id", "node_id", F.lit("strip:1").alias("inv_id"))
    trace = Trace(structures, invocations, flow_in, flow_out, nodes, deletions, lineage)
    return Trace(**{k: rows.to(spark.createDataFrame([], TABLES[k]).schema) for k, rows in trace.tables().items()})
