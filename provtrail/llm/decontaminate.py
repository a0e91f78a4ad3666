"""Benchmark decontamination: size-partitioned containment search with bottom-k MinHash.

An item is contained in a document if the document holds at least ``threshold``
of the item's word shingles. Items are far shorter than most documents, so a
signature of the document says little about them. The sketch is therefore the
item's: its k smallest shingle hashes (bottom-k MinHash), k from its size, for
which containment implies a hit: an item of q shingles may miss q - ceil(t*q) of
them, so of any one more, one at least is in the document.

Items are partitioned by size, each partition twice as wide as the one before. A
partition has the largest k and the largest sketched hash of its own items, and
the least number of shingles that a document needs to contain one of them. A
document searches only the partitions it is large enough for, and each only with
shingle hashes up to the partition's bound: probes carry the partition, and join
its sketches on (partition, hash). Candidates are verified on whole shingles as
text, so the result is exact.

Only DataFrame functions are used.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import alnum_words, text_of, written

#: Candidate documents are broadcast up to this number of ids (8 bytes each).
BROADCAST_IDS = 2_000_000


def shingle_rows(texts: DataFrame, n: int) -> DataFrame:
    """A row for each run of n words, in columns w0, w1, ... in place of ``words``.

    Fewer words make one row with the whole sequence in w0; no words make none.
    The runs are zipped slices that are exploded at once, so all work on them is
    compiled; a function on the array would be interpreted for each word.
    """
    kept = [c for c in texts.columns if c != "words"]
    names = [f"w{k}" for k in range(n)]
    slices = texts.select(*kept, *[F.slice("words", k + 1, F.size("words")).alias(w) for k, w in enumerate(names)])
    runs = F.arrays_zip(*names)
    none = F.lit(None).cast("string")
    short = F.array(F.struct(F.concat_ws(" ", "w0").alias("w0"), *[none.alias(w) for w in names[1:]]))
    cut = F.when(F.size("w0") >= n, F.slice(runs, 1, F.size("w0") - n + 1)).when(F.size("w0") > 0, short)
    return slices.select(*kept, F.explode(cut).alias("run")).select(*kept, *[F.col(f"run.{w}").alias(w) for w in names])


def hashed(rows: DataFrame, n: int) -> DataFrame:
    names = [f"w{k}" for k in range(n)]
    return rows.select(*[c for c in rows.columns if c not in names], F.xxhash64(*names).alias("hash"))


def spelt(rows: DataFrame, n: int) -> DataFrame:
    names = [f"w{k}" for k in range(n)]
    return rows.select(*[c for c in rows.columns if c not in names], F.concat_ws(" ", *names).alias("shingle"))


def item_sketches(items: DataFrame, n: int, threshold: float) -> DataFrame:
    """part, item_row, need, k, hash: the bottom-k MinHash of each item, in the partition of its size."""
    sets = hashed(shingle_rows(items.select("item_row", "words"), n), n).groupBy("item_row").agg(F.array_sort(F.collect_set("hash")).alias("hashes"))
    q = F.size("hashes")
    need = F.ceil(F.lit(threshold) * q - F.lit(1e-9)).cast("int")
    part = F.floor(F.log2(q)).cast("int")
    sized = sets.select(part.alias("part"), "item_row", need.alias("need"), (q - need + 1).alias("k"), "hashes")
    return sized.select("part", "item_row", "need", "k", F.explode(F.slice("hashes", 1, F.col("k"))).alias("hash"))


def size_partitions(sketch: DataFrame) -> list[tuple[int, int, int, int]]:
    """(part, least document size, largest k, largest sketched hash) of each partition: at most one for each doubling of an item's size."""
    found = sketch.groupBy("part").agg(F.min("need"), F.max("k"), F.max("hash"))
    return sorted(tuple(r) for r in found.collect())


def probes_of(words: DataFrame, parts: list[tuple[int, int, int, int]], n: int) -> DataFrame:
    """doc_id, part, hash: the shingle hashes that a document searches in each partition."""
    size = F.greatest(F.size("words") - (n - 1), F.lit(1))
    bounds = [F.when(size >= need, F.lit(top)) for _, need, _, top in parts]
    # the largest bound of a document's partitions is tested on each shingle, the others only on what is left
    most = F.greatest(*bounds) if len(bounds) > 1 else bounds[0] if bounds else F.lit(None).cast("long")
    rows = shingle_rows(words.select("doc_id", size.alias("size"), most.alias("most"), "words").where(F.col("most").isNotNull()), n)
    rows = hashed(rows, n).where(F.col("hash") <= F.col("most"))
    inside = [F.when((F.col("size") >= need) & (F.col("hash") <= F.lit(top)), F.lit(part)) for part, need, _, top in parts]
    inside = F.array(*inside) if inside else F.array().cast("array<int>")
    return rows.select("doc_id", "hash", F.explode(inside).alias("part")).where(F.col("part").isNotNull()).select("doc_id", "part", "hash")


def short_pairs(words: DataFrame, short: DataFrame, n: int) -> list[DataFrame]:
    """doc_id, item_row, n_item, n_shared of items of fewer than n words and the documents that hold them; only for the sizes that occur."""
    found = []
    for (m,) in sorted(short.select(F.size("words")).distinct().collect()):
        want = short.where(F.size("words") == m).select("item_row", F.concat_ws(" ", "words").alias("shingle"))
        have = spelt(shingle_rows(words, m), m)
        found.append(have.join(want, "shingle").select("doc_id", "item_row").distinct())
    one = F.lit(1).cast("long")
    return [rows.select("doc_id", "item_row", one.alias("n_item"), one.alias("n_shared")) for rows in found]


def contained_items(
    docs: DataFrame,
    items: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_col: str = "item_id",
    item_text_col: str = "text",
    n: int = 5,
    threshold: float = 0.8,
    short_inside: bool = False,
) -> DataFrame:
    """doc_id, item_id, n_item, n_shared, containment: each pair with containment of threshold or more.

    Words are lower-cased (A-Z) runs of letters, digits and what is not ASCII.
    Texts without words, null or empty, are in no pair; rows without doc_id or
    item_id neither. With fewer than n words, a text's one shingle is its whole
    sequence; with ``short_inside`` an item of fewer than n words is in every
    document that holds it as consecutive words, too. Rows that share an id and
    text give one row; items that share an id and differ in text are matched
    each, and the best counts.
    """
    if not 0 < threshold <= 1 or math.isnan(threshold):
        raise ValueError("threshold must be in (0, 1]")
    docs = text_of(docs, id_col, text_col).where(F.col("doc_id").isNotNull())
    items = (
        items.select(F.col(item_col).alias("item_id"), alnum_words(F.col(item_text_col)).alias("words"))
        .where(F.col("item_id").isNotNull() & (F.size("words") > 0))
        .distinct()
    )
    items = items.withColumn("item_row", F.xxhash64("item_id", F.concat_ws(" ", "words")))
    sketch = written(item_sketches(items, n, threshold), "sketch")
    parts = size_partitions(sketch)
    words = docs.select("doc_id", alnum_words(F.col("text")).alias("words"))
    found = probes_of(words, parts, n).join(sketch.select("part", "hash", "item_row"), ["part", "hash"])
    hits = written(found.select("doc_id", "item_row").distinct(), "hits")
    ids = hits.select("doc_id").distinct()
    if hits.count() <= BROADCAST_IDS:
        ids = F.broadcast(ids)
    have = spelt(shingle_rows(words.join(ids, "doc_id", "left_semi"), n), n)
    want = spelt(shingle_rows(items.select("item_row", "words"), n), n).distinct()
    n_item = want.groupBy("item_row").agg(F.count("*").alias("n_item"))
    shared = have.join(want, "shingle").distinct().groupBy("doc_id", "item_row").agg(F.count("*").alias("n_shared"))
    pairs = shared.join(hits, ["doc_id", "item_row"], "left_semi").join(n_item, "item_row")
    for rows in short_pairs(words, items.where(F.size("words") < n), n) if short_inside else []:
        pairs = pairs.unionByName(rows)
    pairs = pairs.join(items.select("item_row", "item_id"), "item_row")
    pairs = pairs.select("doc_id", "item_id", "n_item", "n_shared", (F.col("n_shared") / F.col("n_item")).alias("containment"))
    best = F.max_by(F.struct("n_item", "n_shared", "containment"), F.struct("containment", "n_item")).alias("best")
    return (
        pairs.where(F.col("containment") >= threshold - 1e-12)
        .groupBy("doc_id", "item_id")
        .agg(best)
        .select("doc_id", "item_id", "best.n_item", "best.n_shared", "best.containment")
    )
