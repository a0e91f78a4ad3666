"""Line deduplication with levelled sorted runs of line hashes.

A line's key is the line without white space at its ends, A-Z lower-cased. The
store keeps each key once, in sorted runs that are bucketed alike, so a batch
meets them in merge joins that move none of their rows. A batch is anti-joined
with the runs; what is new becomes a run of level 0, what is known goes to a log
of repeats, a table for each batch. A level that is full is merged into one run
of the next. Batches come in descending order of doc_id and hold about equal
numbers of lines, so the first holder a key gets is its largest, which is the
one that keeps the line. Runs and logs are dropped once they have been read.

Only DataFrame functions are used.
"""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType

from .common import SPACE, ascii_lower, dropped, text_of, written

KEY = ["h1", "h2"]


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(SPACE)))


def key_hash(key: Column) -> list[Column]:
    """128 bits in two columns; they stand for the key."""
    return [F.xxhash64(key).alias("h1"), F.xxhash64(F.lit(7), key).alias("h2")]


class SortedRuns:
    """Levels of bucketed, sorted runs with columns h1, h2, n_docs, keeper; a key is in one run at most.

    ``fanout`` runs of a level are merged into one of the next level. ``buckets``
    is the number of buckets that all runs share.
    """

    def __init__(self, spark: SparkSession, buckets: int, fanout: int = 3):
        self.spark, self.buckets, self.fanout = spark, buckets, fanout
        self.levels: list[list[str]] = []
        self.repeats: list[DataFrame] = []

    def _run(self, rows: DataFrame) -> str:
        name = f"corpus_run_{uuid.uuid4().hex}"
        (
            rows.repartition(self.buckets, *KEY)
            .write.bucketBy(self.buckets, *KEY)
            .sortBy(*KEY)
            .saveAsTable(name)
        )
        return name

    def _drop(self, name: str) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {name}")

    def rows(self) -> DataFrame | None:
        runs = [self.spark.table(name) for level in self.levels for name in level]
        return reduce(DataFrame.unionByName, runs) if runs else None

    def add(self, batch: DataFrame) -> None:
        """Take in one batch: a row for each key with its n_docs and its largest doc_id as keeper."""
        incoming = self._run(batch)
        runs = [self.spark.table(name).select(*KEY).hint("merge") for level in self.levels for name in level]
        if not runs:
            self.levels.append([incoming])
            return
        fresh, again = self.spark.table(incoming), []
        for run in runs:
            again.append(self.spark.table(incoming).join(run, KEY, "left_semi").select(*KEY, "n_docs"))
            fresh = fresh.join(run, KEY, "left_anti")
        self.repeats.append(written(reduce(DataFrame.unionByName, again), "repeats"))
        self.levels[0].append(self._run(fresh))
        self._drop(incoming)
        self._compact()

    def _compact(self) -> None:
        at = 0
        while at < len(self.levels):
            if len(self.levels[at]) >= self.fanout:
                merged = self._run(reduce(DataFrame.unionByName, map(self.spark.table, self.levels[at])))
                for name in self.levels[at]:
                    self._drop(name)
                self.levels[at] = []
                if at + 1 == len(self.levels):
                    self.levels.append([])
                self.levels[at + 1].append(merged)
            at += 1

    def frequent(self, min_docs: int) -> DataFrame:
        """Keys held by min_docs documents or more, over all batches so far: h1, h2, keeper."""
        rows = self.rows()
        if self.repeats:
            log = reduce(DataFrame.unionByName, self.repeats).groupBy(*KEY).agg(F.sum("n_docs").alias("again"))
            rows = rows.join(log, KEY, "left").withColumn("n_docs", F.col("n_docs") + F.coalesce("again", F.lit(0)))
        return rows.where(F.col("n_docs") >= min_docs).select(*KEY, "keeper")


    def close(self) -> None:
        """Drop all runs and logs, with their files."""
        for level in self.levels:
            for name in level:
                self._drop(name)
        dropped(*self.repeats)
        self.levels, self.repeats = [], []


def long_line_keys(docs: DataFrame, min_chars: int) -> DataFrame:
    """doc_id, t, pos, h1, h2 of every line whose key has min_chars code points or more; t is the text's hash, pos the line's place from 0."""
    # the hash in a step of its own: beside the generator it would be taken again for each line
    rows = docs.where(F.col("doc_id").isNotNull()).select("doc_id", _text_hash().alias("t"), F.split(F.coalesce("text", F.lit("")), "\n", -1).alias("lines"))
    lines = rows.select("doc_id", "t", F.posexplode("lines").alias("pos", "line"))
    keys = lines.select("doc_id", "t", "pos", line_key(F.col("line")).alias("key")).where(F.char_length("key") >= min_chars)
    return keys.select("doc_id", "t", "pos", *key_hash(F.col("key")))


def _text_hash() -> Column:
    """Tells rows of one doc_id apart whose texts differ."""
    return F.xxhash64(F.coalesce("text", F.lit("")))


def lines_to_drop(docs: DataFrame, min_chars: int, min_docs: int, batches: int, fanout: int) -> DataFrame:
    """doc_id, t, gone: places of the lines that a row loses, for rows that lose any."""
    if not isinstance(docs.schema["doc_id"].dataType, IntegralType):
        raise TypeError("doc_id must be a whole number: batches are cut by its order")
    spark = docs.sparkSession
    keys = written(long_line_keys(docs, min_chars), "lines")
    # lower ends of the batches; few, whatever the input
    shares = [k / batches for k in range(1, batches)]
    cuts = keys.select(F.percentile_approx("doc_id", shares, 1000)).first()[0] if shares else []
    runs = SortedRuns(spark, int(spark.conf.get("spark.sql.shuffle.partitions")), fanout)
    top = None
    for low in [*sorted(set(cuts or []), reverse=True), None]:
        part = keys.select("doc_id", *KEY)
        part = part if top is None else part.where(F.col("doc_id") < top)
        part = part if low is None else part.where(F.col("doc_id") >= low)
        runs.add(part.distinct().groupBy(*KEY).agg(F.count("*").alias("n_docs"), F.max("doc_id").alias("keeper")))
        top = low
    # a table of its own: against bucketed runs the keys of a very common line could not be split
    frequent = written(runs.frequent(min_docs), "frequent")
    runs.close()
    gone = keys.join(frequent, KEY).where(F.col("doc_id") != F.col("keeper"))
    gone = written(gone.groupBy("doc_id", "t").agg(F.collect_set("pos").alias("gone")), "gone")
    dropped(keys, frequent)
    return gone


def _kept(text: Column, gone: Column) -> Column:
    """The text without the lines at the places in gone, null where there are none; linear in its lines."""

    def joined(lines: Column) -> Column:
        places = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), gone)
        return F.array_join(F.transform(places, lambda p: F.get(lines, p)), "\n")

    # the lines are an element of an array, so that the functions above see them as a value and don't split again
    lines = F.array(F.split(text, "\n", -1))
    return F.when(gone.isNotNull(), F.get(F.transform(lines, joined), F.lit(0)))


def dedup_lines(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    min_chars: int = 40,
    min_docs: int = 5,
    batches: int = 4,
    fanout: int = 3,
) -> DataFrame:
    """doc_id, text, n_lines, n_dropped, kept_text for each row of docs.

    A line goes if its key has ``min_chars`` code points, ``min_docs`` different
    doc_ids hold it, and this is not the largest of them. A null or empty text is
    one empty line. Rows that share a doc_id are one document. A row without
    doc_id counts for no key and keeps all its lines. doc_id is a whole number, as
    batches are cut by its order; other types raise TypeError. Empty tables give
    empty results; columns other than the two named play no part.
    """
    docs = text_of(docs, id_col, text_col)
    gone = lines_to_drop(docs, min_chars, min_docs, batches, fanout)
    text = F.coalesce("text", F.lit(""))
    joined = docs.withColumn("t", _text_hash()).join(gone, ["doc_id", "t"], "left")
    return joined.select(
        "doc_id",
        "text",
        F.size(F.split(text, "\n", -1)).cast("long").alias("n_lines"),
        F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_dropped"),
        F.coalesce(_kept(text, F.col("gone")), text).alias("kept_text"),
    )


def without_repeated_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, batches: int = 4, fanout: int = 3) -> DataFrame:
    """docs with the kept text in column text, all rows and columns as they are otherwise."""
    gone = lines_to_drop(text_of(docs), min_chars, min_docs, batches, fanout)
    gone = gone.select(F.col("doc_id").alias("__doc_id"), F.col("t").alias("__t"), F.col("gone").alias("__gone"))
    text = F.coalesce(docs["text"], F.lit(""))
    hashed = F.xxhash64(text)
    joined = docs.join(gone, (docs["doc_id"] == F.col("__doc_id")) & (hashed == F.col("__t")), "left")
    kept = F.coalesce(_kept(text, F.col("__gone")), docs["text"])
    return joined.select(*[kept.alias("text") if c == "text" else docs[c] for c in docs.columns])
