"""Near-duplicate detection with an LSH forest.

Texts with equal shingle sets form a class, whose smallest doc_id stands for it.
A class has a MinHash signature, cut into one label of ``DEPTH`` values for each
tree. Every tree is a sorted order of the labels. Neighbours in an order that
share at least ``least_depth`` values are candidates: the longest common prefix
adapts the depth to each region, deep where many labels are alike, shallow where
few are. ``least_depth`` is the largest depth at which a pair at the threshold
shares no region with a probability of ``MISS`` at most.

Neighbours alone could miss a link whose ends lie apart in every order. So after
the neighbours' links have been confirmed and components formed, regions are
searched for links between different components. A region is what shares the
first values of a label: ``least_depth`` of them, and more where that holds too
many classes, each region at the first depth at which it is small. Links at the
threshold may lie apart there, so the regions of least depth follow, with the
components that are left. Signatures and set sizes discard pairs that cannot be
links. A region is dealt out in blocks, and only members outside its largest
component visit all blocks, so a hot group costs each task a bounded share. No
pair inside a component is looked at. Every link that is used has been confirmed
on the shingles themselves.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import slices
from .common import dropped, text_of, tidied, written
from .lm import Hashes
from .quality import mixed

TREES, DEPTH = 16, 8
MISS = 2e-5
#: Members of a region, and shingles in their sets, that one task holds.
REGION_ROWS, REGION_SHINGLES = 1024, 1_000_000
#: Candidate documents are broadcast up to this number of ids (8 bytes each).
BROADCAST_IDS = 1_000_000
_ODD = mixed(np.arange(1, 2 * TREES * DEPTH + 1, dtype=np.uint64))
FACTORS, MASKS = _ODD[: TREES * DEPTH] | np.uint64(1), _ODD[TREES * DEPTH :]
FEATURES = "doc_id bigint, n_shingles bigint, h1 bigint, h2 bigint, signature binary"


def least_depth(threshold: float) -> int:
    """See the module's text."""
    return max([d for d in range(1, DEPTH + 1) if (1 - threshold**d) ** TREES <= MISS], default=1)


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode().lower().split()


def shingle_set(text: str | None, n: int = 5) -> frozenset[tuple[bytes, ...]]:
    """Distinct runs of n words; of fewer words the whole sequence; nothing without words."""
    words = words_of(text)
    if len(words) < n:
        return frozenset([tuple(words)] if words else [])
    return frozenset(zip(*(words[k:] for k in range(n)), strict=False))


def shingle_hashes(words: np.ndarray, n: int) -> np.ndarray:
    """The same as sorted 64-bit hashes, from the words' hashes."""
    if len(words) < n:
        runs, width = words.reshape(1, -1), len(words)
        if not width:
            return words
    else:
        runs, width = np.lib.stride_tricks.sliding_window_view(words, n), n
    h = np.full(len(runs), width, np.uint64)
    for k in range(width):
        h = mixed(h + runs[:, k])
    return np.unique(h)


def features(docs: DataFrame, n: int) -> DataFrame:
    """Size, 128-bit hash and MinHash signature of each text's shingle set."""

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Hashes()
        for whole in batches:
            for batch in slices(whole, "text", 2_000_000):
                sets = []
                for text in batch.column("text").to_pylist():
                    words = words_of(text)
                    sets.append(shingle_hashes(np.fromiter(map(known.__getitem__, words), np.uint64, len(words)), n))
                sizes = np.array([len(s) for s in sets], np.int64)
                full = np.flatnonzero(sizes)
                signature = np.full((len(sets), TREES * DEPTH), 0xFFFFFFFF, ">u4")
                h = np.zeros((2, len(sets)), np.uint64)
                if len(full):
                    flat = np.concatenate(sets)
                    starts = np.cumsum(sizes[full]) - sizes[full]
                    h[0, full], h[1, full] = (np.add.reduceat(mixed(flat ^ c), starts) for c in MASKS[:2])
                    room = np.empty_like(flat)
                    for k, (a, c) in enumerate(zip(FACTORS, MASKS, strict=True)):
                        np.multiply(np.bitwise_xor(flat, c, out=room), a, out=room)
                        signature[full, k] = np.minimum.reduceat(room, starts) >> np.uint64(32)
                raw = signature.tobytes()
                width = 4 * TREES * DEPTH
                columns = [batch.column("doc_id"), pa.array(sizes), *(pa.array(x.view(np.int64)) for x in h)]
                columns.append(pa.array([raw[i * width : (i + 1) * width] for i in range(len(sets))], pa.binary()))
                yield pa.RecordBatch.from_arrays(columns, [c.split(" ")[0] for c in FEATURES.split(", ")])

    return docs.mapInArrow(run, FEATURES)


def labels(classes: DataFrame) -> DataFrame:
    """A row for each class and tree: tree, label, rep, n."""
    parts = [F.struct(F.lit(t).alias("tree"), F.substring("signature", 4 * DEPTH * t + 1, 4 * DEPTH).alias("label")) for t in range(TREES)]
    return classes.select("rep", "n", F.explode(F.array(*parts)).alias("at")).select("at.tree", "at.label", "rep", "n")


def _prefix(tree: np.ndarray, label: np.ndarray) -> np.ndarray:
    """Common values of each row with the row before it."""
    same = (label[1:] == label[:-1]).astype(np.int64)
    return np.where(tree[1:] == tree[:-1], np.cumprod(same, axis=1).sum(1), 0)


def _region(tree: np.ndarray, label: np.ndarray, depth: int) -> np.ndarray:
    h = tree.astype(np.uint64) + np.uint64(1)
    for k in range(depth):
        h = mixed(h + label[:, k].astype(np.uint64))
    return h.view(np.int64)


FOREST = "kind int, pid int, tree int, label binary, region bigint, a bigint, b bigint, n bigint"


def _rows(kind: int, pid: int, tree, label, region, a, b, size) -> pa.RecordBatch:
    n = len(a)
    none = lambda t: pa.nulls(n, t)
    return pa.RecordBatch.from_arrays(
        [
            pa.array(np.full(n, kind, np.int32)),
            pa.array(np.full(n, pid, np.int32)),
            none(pa.int32()) if tree is None else pa.array(tree.astype(np.int32)),
            none(pa.binary()) if label is None else pa.array([bytes(x) for x in label], pa.binary()),
            none(pa.int64()) if region is None else pa.array(region),
            pa.array(a.astype(np.int64)),
            none(pa.int64()) if b is None else pa.array(b.astype(np.int64)),
            none(pa.int64()) if size is None else pa.array(size.astype(np.int64)),
        ],
        [c.split(" ")[0] for c in FOREST.split(", ")],
    )


def _neighbours(batches: Iterator[pa.RecordBatch], depth: int, threshold: float, pid: int | None = None) -> Iterator[pa.RecordBatch]:
    """Of sorted labels: kind 0 pairs of neighbours whose sizes allow a link, 1 members of regions, 2 the first and last row."""
    pid = TaskContext.get().partitionId() if pid is None else pid
    before = None
    for batch in batches:
        if not batch.num_rows:
            continue
        tree, rep, n = (np.asarray(batch.column(c)).astype(np.int64) for c in ("tree", "rep", "n"))
        label = np.frombuffer(b"".join(batch.column("label").to_pylist()), ">u4").reshape(len(tree), DEPTH)
        if before is None:
            yield _rows(2, pid, tree[:1], label[:1], None, rep[:1], None, n[:1])
        else:
            tree, label, rep, n = (np.concatenate(x) for x in zip(before, (tree, label, rep, n), strict=True))
        at = np.flatnonzero((_prefix(tree, label) >= depth) & (rep[1:] != rep[:-1]))
        if len(at):
            inside = np.unique(np.r_[at, at + 1])
            yield _rows(1, pid, tree[inside], label[inside], _region(tree[inside], label[inside], depth), rep[inside], None, None)
            at = at[np.minimum(n[at], n[at + 1]) >= (threshold - 1e-9) * np.maximum(n[at], n[at + 1])]
            yield _rows(0, pid, None, None, None, np.minimum(rep[at], rep[at + 1]), np.maximum(rep[at], rep[at + 1]), None)
        before = tree[-1:], label[-1:], rep[-1:], n[-1:]
    if before is not None:
        yield _rows(2, pid, before[0], before[1], None, before[2], None, before[3])


def forest(classes: DataFrame, depth: int, threshold: float) -> tuple[DataFrame, DataFrame]:
    """(pairs: a, b of neighbours, each once; members: tree, region, rep, label of regions with two classes or more)."""
    ordered = labels(classes).repartitionByRange("tree", "label", "rep").sortWithinPartitions("tree", "label", "rep")
    found = ordered.select("tree", "label", "rep", "n").mapInArrow(partial(_neighbours, depth=depth, threshold=threshold), FOREST)
    found = written(found, "forest")
    # the edges, two rows for each partition, join the partitions
    edges = found.where("kind = 2").select("pid", "tree", "label", F.col("a").alias("rep"), "n").coalesce(1).sortWithinPartitions("pid", "tree", "label", "rep")
    edges = edges.mapInArrow(partial(_neighbours, depth=depth, threshold=threshold, pid=-1), FOREST)
    both = found.unionByName(edges)
    members = written(both.where("kind = 1").select("tree", "region", F.col("a").alias("rep"), "label").distinct(), "members")
    pairs = written(both.where("kind = 0").select("a", "b").distinct(), "pairs")
    dropped(found)
    return pairs, members


def deeper(members: DataFrame, depth: int, most: int) -> DataFrame | None:
    """tree, region, rep of regions with more than ``most`` classes, cut at the first depth at which a part is small enough; None if there are none."""
    sizes = members.groupBy("tree", "region").agg(F.count("*").alias("size")).where(F.col("size") > most)
    hot = written(members.join(sizes.select("tree", "region"), ["tree", "region"], "left_semi").select("tree", "rep", "label"), "hot")
    if hot.isEmpty():
        dropped(hot)
        return None
    parts = [F.struct(F.lit(d).alias("d"), F.xxhash64("tree", F.lit(d), F.substring("label", 1, 4 * d)).alias("region")) for d in range(depth + 1, DEPTH + 1)]
    at = hot.select("tree", "rep", F.explode(F.array(*parts)).alias("at")).select("tree", "rep", "at.*")
    small = at.groupBy("d", "region").agg(F.count("*").alias("size")).where((F.col("size") <= most) | (F.col("d") == DEPTH))
    cut = written(at.join(small.select("d", "region"), ["d", "region"]).groupBy("tree", "rep").agg(F.min_by("region", "d").alias("region")), "deeper")
    dropped(hot)
    return cut


def texts_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """doc_id, text of the documents in ids (doc_id, each once)."""
    ids = written(ids, "ids")
    return docs.join(F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids, "doc_id", "left_semi")


def confirmed(pairs: DataFrame, docs: DataFrame, threshold: float, n: int) -> DataFrame:
    """pairs (a, b, each once) with ``linked``: whether the whole sets have the similarity."""
    pairs = written(pairs.select("a", "b"), "pairs")
    texts = written(texts_of(docs, pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()), "texts")
    left = texts.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a"))
    right = texts.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b"))
    hundredths = round(100 * threshold, 6)

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets: dict[str, frozenset] = {}
            keep = []
            for x, y in zip(batch.column("text_a").to_pylist(), batch.column("text_b").to_pylist(), strict=True):
                if len(sets) > 200:
                    sets.clear()
                for t in {x, y} - sets.keys():
                    sets[t] = shingle_set(t, n)
                both = len(sets[x] & sets[y])
                keep.append(both > 0 and 100 * both >= hundredths * (len(sets[x]) + len(sets[y]) - both))
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), pa.array(keep, pa.bool_())], ["a", "b", "linked"])

    # documents that share a doc_id are one: a pair is linked if any of their texts are
    judged = pairs.join(left, "a").join(right, "b").select("a", "b", "text_a", "text_b").mapInArrow(run, "a bigint, b bigint, linked boolean")
    judged = written(judged.groupBy("a", "b").agg(F.max("linked").alias("linked")), "links")
    dropped(pairs, texts)
    return judged


def components(links: DataFrame) -> DataFrame:
    """node, root (the smallest node it reaches) for each node of links (a, b), by large and small stars in turn."""
    edges = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    edges, mark = written(edges, "edges"), None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
        before, edges = edges, written(small.select("e.u", "e.v").where("u <> v").distinct(), "edges")
        dropped(before)
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        mark = now


@tidied
def _sets(batches: Iterator[pa.RecordBatch], n: int) -> Iterator[pa.RecordBatch]:
    known = Hashes()
    for whole in batches:
        for batch in slices(whole, "text", 2_000_000):
            words = map(words_of, batch.column("text").to_pylist())
            sets = [shingle_hashes(np.fromiter(map(known.__getitem__, w), np.uint64, len(w)), n).tobytes() for w in words]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sets, pa.binary())], ["rep", "shingles"])


class _Block:
    """Rows of one region and block; links queries to rows of other components."""

    def __init__(self, threshold: float, depth: int | None, refused: frozenset):
        self.threshold, self.depth, self.refused = threshold, depth, refused
        k = TREES * DEPTH
        self.least = math.floor(k * threshold - 4.5 * math.sqrt(k * threshold * (1 - threshold)))
        self.parts: list[dict] = []
        self.held: dict | None = None
        self.joined: dict[int, int] = {}

    @staticmethod
    def arrays(batch: pa.RecordBatch) -> dict:
        return {
            "rep": np.asarray(batch.column("rep")),
            "root": np.asarray(batch.column("root")).copy(),
            "n": np.asarray(batch.column("n")).astype(float),
            "signature": np.frombuffer(b"".join(batch.column("signature").to_pylist()), ">u4").reshape(-1, TREES * DEPTH).astype(np.uint32),
            "shingles": [np.frombuffer(x, np.uint64) for x in batch.column("shingles").to_pylist()],
            "tree": np.asarray(batch.column("tree")),
        }

    def hold(self, batch: pa.RecordBatch) -> None:
        self.parts.append(self.arrays(batch))

    def root(self, r: int) -> int:
        while r in self.joined:
            r = self.joined[r]
        return r

    def links(self, batch: pa.RecordBatch) -> list[tuple[int, int]]:
        if self.held is None:
            names = self.parts[0] if self.parts else {}
            self.held = {c: [x for p in self.parts for x in p[c]] if c == "shingles" else np.concatenate([p[c] for p in self.parts]) for c in names}
        rows, out = self.held, []
        if not rows:
            return out
        queries = self.arrays(batch)
        for q, (rep, n, signature, mine, tree) in enumerate(zip(*(queries[c] for c in ("rep", "n", "signature", "shingles", "tree")), strict=True)):
            own = self.root(int(queries["root"][q]))
            at = np.flatnonzero((rows["root"] != own) & (np.minimum(rows["n"], n) >= (self.threshold - 1e-9) * np.maximum(rows["n"], n)))
            if not len(at):
                continue
            same = rows["signature"][at] == signature
            alike = same.sum(1)
            fit = alike >= self.least
            if self.depth:  # each pair in the first tree where it meets
                fit &= same.reshape(len(at), TREES, DEPTH)[:, :, : self.depth].all(2).argmax(1) == tree
            for r in at[fit][np.argsort(-alike[fit], kind="stable")].tolist():
                other = int(rows["root"][r])
                pair = min(int(rep), int(rows["rep"][r])), max(int(rep), int(rows["rep"][r]))
                if other == own or pair in self.refused:
                    continue
                theirs = rows["shingles"][r]
                both = len(np.intersect1d(mine, theirs, assume_unique=True))
                if 100 * both >= round(100 * self.threshold, 6) * (len(mine) + len(theirs) - both):
                    out.append(pair)
                    self.joined[other] = own
                    rows["root"][rows["root"] == other] = own
        return out


@tidied
def _across(batches: Iterator[pa.RecordBatch], threshold: float, depth: int | None, refused: frozenset) -> Iterator[pa.RecordBatch]:
    """Links between components; batches are sorted by region, block and whether the row is a query."""
    key, block = None, _Block(threshold, depth, refused)
    for batch in batches:
        if not batch.num_rows:
            continue
        values = np.stack([np.asarray(batch.column(c).cast(pa.int64())) for c in ("region", "block", "query")])
        cuts = [0, *(np.flatnonzero((values[:, 1:] != values[:, :-1]).any(0)) + 1).tolist(), batch.num_rows]
        out: list[tuple[int, int]] = []
        for i, j in zip(cuts, cuts[1:], strict=False):
            region, number, query = values[:, i].tolist()
            if (region, number) != key:
                key, block = (region, number), _Block(threshold, depth, refused)
            if query:
                out += block.links(batch.slice(i, j - i))
            else:
                block.hold(batch.slice(i, j - i))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*out, strict=True)], ["a", "b"])


def across_components(
    members: DataFrame, classes: DataFrame, roots: DataFrame, docs: DataFrame, threshold: float, depth: int | None, n: int, refused: frozenset = frozenset()
) -> DataFrame:
    """a, b: links between members of a region from different components, enough to join all that are linked.

    Links are by the shingles' hashes; ``refused`` holds pairs whose shingles differ
    all the same. With ``depth`` a pair is looked at in one tree only.
    """
    own = members.join(roots.withColumnRenamed("node", "rep"), "rep", "left").withColumn("root", F.coalesce("root", "rep"))
    own = own.join(classes.select("rep", "n"), "rep")
    by_root = own.groupBy("region", "root").agg(F.count("*").alias("size"), F.sum("n").alias("shingles"))
    regions = by_root.groupBy("region").agg(
        F.sum("size").alias("total"), F.sum("shingles").alias("shingles"), F.max_by("root", F.struct("size", "root")).alias("main"), F.count("*").alias("roots")
    )
    blocks = F.ceil(F.greatest(F.col("total") / REGION_ROWS, F.col("shingles") / REGION_SHINGLES)).cast("int")
    # a region of two has had its one pair confirmed
    regions = regions.where("total > 2 AND roots > 1").select("region", "main", blocks.alias("blocks"))
    named = written(own.drop("n").join(regions, "region"), "regions")
    sets = texts_of(docs, named.select(F.col("rep").alias("doc_id")).distinct()).mapInArrow(partial(_sets, n=n), "rep bigint, shingles binary")
    rows = named.join(classes.select("rep", "n", "signature"), "rep").join(sets, "rep")
    kept = ["region", "tree", "rep", "root", "n", "signature", "shingles"]
    held = rows.select(*kept, F.lit(False).alias("query"), F.pmod(F.xxhash64("rep"), F.col("blocks").cast("long")).cast("int").alias("block"))
    asked = rows.where("root <> main").select(*kept, F.lit(True).alias("query"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"))
    dealt = held.unionByName(asked).repartition("region", "block").sortWithinPartitions("region", "block", "query")
    links = written(dealt.mapInArrow(partial(_across, threshold=threshold, depth=depth, refused=refused), "a bigint, b bigint").distinct(), "links")
    dropped(named)
    return links


def joined(roots: DataFrame, members: DataFrame, classes: DataFrame, docs: DataFrame, threshold: float, depth: int | None, n: int) -> DataFrame:
    """roots (node, root) after the links that ``across_components`` finds, each confirmed on whole sets."""
    refused: frozenset = frozenset()
    while True:
        found = across_components(members, classes, roots, docs, threshold, depth, n, refused)
        if found.isEmpty():
            return roots
        judged = confirmed(found, docs, threshold, n)
        # equal hashes of different shingles: none are to be expected, but one could hide another link
        wrong = frozenset((r.a, r.b) for r in judged.where("NOT linked").collect())
        known = roots.select(F.col("node").alias("a"), F.col("root").alias("b"))
        roots = components(known.unionByName(judged.where("linked").select("a", "b")))
        dropped(found, judged)
        if not wrong:
            return roots
        refused |= wrong


def near_duplicates(
    docs: DataFrame, threshold: float = 0.85, n: int = 5, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each row of docs.

    Words are lower-cased (A-Z) and parted by white space. Links are pairs of
    texts whose sets of n-word shingles have a Jaccard similarity of threshold
    or more. ``component_id`` is the smallest doc_id reached, kept tells whether
    it is the row's own. A text without words, null or empty, is linked with
    nothing. Rows that share a doc_id are one document. A row without doc_id is
    linked with nothing, has no component_id and is kept.
    """
    docs = text_of(docs, id_col, text_col).withColumn("doc_id", F.col("doc_id").cast("long"))
    found = written(features(docs, n), "features")
    full = found.where("doc_id IS NOT NULL AND n_shingles > 0")
    classes = full.groupBy("h1", "h2").agg(F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n"), F.first("signature").alias("signature"))
    classes = written(classes, "classes")
    depth = least_depth(threshold)
    pairs, members = forest(classes, depth, threshold)
    named = docs.where("doc_id IS NOT NULL")
    judged = confirmed(pairs, named, threshold, n)
    roots = components(judged.where("linked"))
    hot = deeper(members, depth, REGION_ROWS)
    if hot is not None:
        roots = joined(roots, hot, classes, named, threshold, None, n)
        dropped(hot)
    roots = joined(roots, members.drop("label"), classes, named, threshold, depth, n)
    # documents of a class, of classes that share a doc_id, and of linked classes
    of = found.where("doc_id IS NOT NULL").join(classes.select("h1", "h2", "rep"), ["h1", "h2"], "left")
    of = of.join(roots.withColumnRenamed("node", "rep"), "rep", "left").select("doc_id", F.coalesce("root", "rep", "doc_id").alias("component_id"))
    of = of.groupBy("doc_id").agg(F.min("component_id").alias("component_id"))
    out = found.select("doc_id", "n_shingles").join(of, "doc_id", "left")
    out = written(out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))), "components")
    dropped(found, classes, pairs, members, judged)
    return out
