"""Language-model scores by deleted interpolation of n-grams.

Each order k mixes its maximum-likelihood estimate with the model of the order
below: P_k = a * c(context, w) / c(context) + (1 - a) * P_(k-1), down to a uniform
P_0 over the words seen and one for all others. The weight a depends on how often
the context was seen (buckets of powers of two). Weights are learned on held-out
counts: a tenth of the training texts is put aside, and expectation-maximisation
fits each order's weights to these texts under the counts of the others. The
final counts are those of all training texts.

Counts move as arrays, not as rows. Documents are packed into blocks of token
numbers. A block sends its distinct n-grams to shards by hash, sorted, as byte
planes of their differences; a shard adds up the counts of all blocks and sends
each block the totals of its own keys; a block scores its documents with these.
So common n-grams are summed before they move and no task holds the whole model.
The number of shards follows the tokens, so a shard's memory doesn't grow with the
corpus; messages get smaller instead, down to a row for each key at worst. For
each order the driver sees a histogram of (bucket, ratio of the two estimates):
expectation-maximisation of two components needs no more.

64-bit hashes stand for words. Longer n-grams move as 6 bytes within their shard,
so one shares its count with another with a probability of shard keys / 2**48, at
any size of the corpus.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bpe import slices
from .common import dropped, tidied, written
from .quality import mixed

ORDER = 3
#: Stand-ins for the end of a text and for the context of its first token.
END, START = np.uint64(0x0123456789ABCDEF), np.uint64(0xFEDCBA9876543210)
ODD = np.uint64(0x9E3779B97F4A7C15)
BLOCK_BYTES = 5_000_000
#: Tokens of the corpus for each shard.
SHARD_TOKENS = 2_000_000
CACHE_WORDS = 300_000
#: Histogram: buckets of the context, and steps of an octave and octaves to either side for the ratio.
BUCKETS, STEPS, OCTAVES = 48, 8, 64
CELLS = 2 * STEPS * OCTAVES + 1
BLOCK = "block string, dev boolean, n_tokens bigint, n_train bigint, n_docs bigint, doc_id array<bigint>, train binary, size binary, vocab binary, tokens binary"


def packed(a: np.ndarray, width: int | None = None) -> bytes:
    """Byte planes, the ``width`` lowest bytes of each value."""
    planes = np.ascontiguousarray(a).view("u1").reshape(len(a), a.itemsize).T[: width or a.itemsize]
    return zstandard.ZstdCompressor(level=1).compress(planes.tobytes())


def unpacked(raw: bytes, dtype: str, width: int | None = None) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(raw), "u1").reshape(width or size, -1)
    out = np.zeros((planes.shape[1], size), "u1")
    out[:, : len(planes)] = planes.T
    return out.view(dtype).ravel()


def packed_keys(keys: np.ndarray, width: int) -> bytes:
    """Ascending keys as differences."""
    return packed(np.diff(keys, prepend=np.uint64(0)).astype("<u8"), width)


def unpacked_keys(raw: bytes, width: int) -> np.ndarray:
    return np.cumsum(unpacked(raw, "<u8", width), dtype=np.uint64)


def key_width(kind: int) -> int:
    return 8 if kind == 1 else 6


class Hashes(dict):
    """64-bit hash of each word; forgets when it has grown too large."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= CACHE_WORDS:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value


def in_training(doc_id: Column, modulus: int = 10) -> Column:
    """Whether crc32 of the doc_id as text isn't divisible; a null doc_id counts as an empty text, which is."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % modulus != 0


def put_aside(doc_id: Column, modulus: int = 10) -> Column:
    """Which training texts the weights are learned on, by a hash of the doc_id."""
    return F.pmod(F.xxhash64(F.coalesce(doc_id.cast("string"), F.lit(""))), F.lit(modulus)) == 0


def blocks_of(docs: DataFrame) -> DataFrame:
    """docs (doc_id, text, train, dev) as blocks: word hashes by falling frequency, and token numbers. A block is of dev texts or of others."""

    def block(dev: bool, ids: list, train: list, hashes: list[np.ndarray]) -> pa.RecordBatch:
        flat = np.concatenate([x for h in hashes for x in (h, END.reshape(1))])
        size = np.array([len(h) + 1 for h in hashes], np.int32)
        vocab, tokens, n = np.unique(flat, return_inverse=True, return_counts=True)
        order = np.argsort(-n, kind="stable")
        place = np.empty(len(order), np.int32)
        place[order] = np.arange(len(order), dtype=np.int32)
        learns = np.array(train, "u1")
        row = [uuid.uuid4().hex, dev, len(flat), int(size[learns > 0].sum()), int(learns.sum()), ids, packed(learns), packed(size), packed(vocab[order]), packed(place[tokens])]
        kinds = [pa.string(), pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), *[pa.binary()] * 4]
        names = [c.split(" ")[0] for c in BLOCK.split(", ")]
        return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, kinds, strict=True)], names)

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, aside, held = Hashes(), ([], [], []), 0
        for whole in batches:
            for batch in slices(whole, "text", BLOCK_BYTES):
                own = ([], [], [])
                for doc_id, text, train, dev in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "train", "dev")), strict=True):
                    words = (text or "").encode().lower().split()
                    held += len(text or "") if dev else 0
                    for to, x in zip(aside if dev else own, (doc_id, train, np.fromiter(map(known.__getitem__, words), np.uint64, len(words))), strict=True):
                        to.append(x)
                if own[0]:
                    yield block(False, *own)
                if held >= BLOCK_BYTES:
                    yield block(True, *aside)
                    aside, held = ([], [], []), 0
        if aside[0]:
            yield block(True, *aside)

    return docs.mapInArrow(run, BLOCK)


class Block:
    """A row of ``blocks_of``: its n-grams of each order, and which of them each token ends."""

    def __init__(self, row: dict, shards: int, order: int):
        self.doc_id, self.shards = row["doc_id"], shards
        self.train = unpacked(row["train"], "u1").astype(bool)
        self.size = unpacked(row["size"], "<i4").astype(np.int64)
        self.first = np.r_[0, np.cumsum(self.size)[:-1]]
        vocab, tokens = unpacked(row["vocab"], "<u8"), unpacked(row["tokens"], "<i4").astype(np.int64)
        self.keys, self.of = {1: vocab}, {1: tokens}
        for k in range(2, order + 1):
            below = self.keys[k - 1]
            code = np.empty_like(tokens)
            code[1:] = self.of[k - 1][:-1]
            code[self.first] = len(below)  # the start
            code = code * len(vocab) + tokens
            code, self.of[k] = np.unique(code, return_inverse=True)
            self.keys[k] = mixed(mixed(np.append(below, START)[code // len(vocab)]) + vocab[code % len(vocab)] * ODD)

    def places(self, kind: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(shard, which keys, what moves of them in ascending order) for each shard that is asked."""
        keys = self.keys[kind]
        moves = keys if kind == 1 else keys & np.uint64((1 << 48) - 1)
        shard = ((keys >> np.uint64(40)) % np.uint64(self.shards)).astype(np.int64)
        order = np.lexsort((moves, shard))
        cuts = np.r_[0, np.flatnonzero(np.diff(shard[order])) + 1, len(order)]
        for i, j in zip(cuts, cuts[1:], strict=False):
            if j > i:
                yield int(shard[order[i]]), order[i:j], moves[order[i:j]]

    def requests(self, kind: int) -> Iterator[tuple[int, bytes, bytes]]:
        """(shard, keys, counts in training)."""
        learned = self.of[kind][np.repeat(self.train, self.size)]
        counts = np.bincount(learned, minlength=len(self.keys[kind])).astype("<u8")
        for shard, at, moves in self.places(kind):
            yield shard, packed_keys(moves, key_width(kind)), packed(counts[at])

    def answered(self, answers: list[dict], column: str, kinds: int) -> list[np.ndarray]:
        """For each order the total of the n-gram that each token ends."""
        got, out = {(a["kind"], a["shard"]): a[column] for a in answers}, []
        for kind in range(1, kinds + 1):
            totals = np.zeros(len(self.keys[kind]), np.int64)
            for shard, at, _ in self.places(kind):
                totals[at] = unpacked(got[kind, shard], "<u8")
            out.append(totals[self.of[kind]])
        return out

    def estimates(self, counts: list[np.ndarray], seen: Seen) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Of each token, order by order: whether its context was seen, the context's bucket, the maximum-likelihood estimate."""
        n = len(counts[0])
        yield np.full(n, seen.tokens > 0), np.zeros(n, np.int64), counts[0] / max(seen.tokens, 1)
        for below, own in zip(counts, counts[1:], strict=False):
            context = np.empty_like(below)
            context[1:] = below[:-1]
            context[self.first] = seen.docs
            yield context > 0, _bucket(context), own / np.maximum(context, 1)


class Seen:
    """What a part of the texts holds: tokens, texts, different tokens."""

    def __init__(self, tokens: int, docs: int, distinct: int):
        self.tokens, self.docs, self.distinct = tokens, docs, distinct


def _bucket(n: np.ndarray) -> np.ndarray:
    """0 for a context that was never seen, then by powers of two."""
    return np.minimum(np.floor(np.log2(np.maximum(n, 0) + 1)), BUCKETS - 1).astype(np.int64)


def _sums(table: pa.Table) -> pa.Table:
    """Adds up a shard: for each block the totals of its keys, over all texts and, for dev blocks, over texts not put aside; and the number of distinct keys seen."""
    kind = table.column("kind")[0].as_py()
    keys = [unpacked_keys(k, key_width(kind)) for k in table.column("keys").to_pylist()]
    counts = [unpacked(c, "<u8") for c in table.column("counts").to_pylist()]
    dev = table.column("dev").to_pylist()
    ends = np.cumsum([len(k) for k in keys])
    distinct, place = np.unique(np.concatenate(keys), return_inverse=True)
    of_dev = np.repeat(dev, [len(k) for k in keys])
    flat = np.concatenate(counts)
    kept = np.bincount(place, np.where(of_dev, 0, flat), len(distinct)).astype("<u8")
    totals = np.bincount(place, flat, len(distinct)).astype("<u8")
    n, rows = table.num_rows, [place[e - len(k) : e] for k, e in zip(keys, ends, strict=True)]
    return pa.table(
        {
            "block": table.column("block"),
            "kind": table.column("kind"),
            "shard": table.column("shard"),
            "totals": pa.array([packed(totals[at]) for at in rows], pa.binary()),
            "kept": pa.array([packed(kept[at]) if d else None for at, d in zip(rows, dev, strict=True)], pa.binary()),
            "seen": pa.array([int((totals > 0).sum())] + [0] * (n - 1), pa.int64()),
            "seen_kept": pa.array([int((kept > 0).sum())] + [0] * (n - 1), pa.int64()),
        }
    )


def totals_of(blocks: DataFrame, kinds: list[int], shards: int) -> DataFrame:
    """block, kind, shard, totals, kept, seen, seen_kept: what each block gets to know of its n-grams of some orders."""

    @tidied
    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                block = Block(row, shards, max(kinds))
                for kind in kinds:
                    shard, keys, counts = zip(*block.requests(kind), strict=True)
                    n = len(shard)
                    columns = [pa.array([row["block"]] * n), pa.array([row["dev"]] * n), pa.array([kind] * n, pa.int32()), pa.array(shard, pa.int32()), pa.array(keys, pa.binary()), pa.array(counts, pa.binary())]
                    yield pa.RecordBatch.from_arrays(columns, ["block", "dev", "kind", "shard", "keys", "counts"])

    asked = blocks.mapInArrow(ask, "block string, dev boolean, kind int, shard int, keys binary, counts binary")
    return written(asked.groupBy("kind", "shard").applyInArrow(_sums, "block string, kind int, shard int, totals binary, kept binary, seen long, seen_kept long"), "totals")


def cell_of(ratio: np.ndarray) -> np.ndarray:
    """Number of the step of an octave that holds the ratio; 0 for zero."""
    with np.errstate(divide="ignore"):
        step = np.floor(np.log2(ratio) * STEPS) + STEPS * OCTAVES
    return np.where(ratio > 0, np.clip(step, 0, CELLS - 2) + 1, 0).astype(np.int64)


def learn_weights(cells: list[tuple[int, int]], rounds: int = 200) -> np.ndarray:
    """Weight of the estimate for each bucket, by expectation-maximisation on {bucket * CELLS + cell: count}. A bucket that nothing was put aside for keeps the start."""
    weights = np.full(BUCKETS, 0.5)
    if not cells:
        return weights
    code, n = np.array(cells, np.int64).T
    bucket, cell = code // CELLS, code % CELLS
    ratio = np.where(cell > 0, 2.0 ** ((cell - 0.5) / STEPS - OCTAVES), 0.0)
    total = np.bincount(bucket, n, BUCKETS) + 1
    for _ in range(rounds):
        mine = weights[bucket] * ratio
        share = n * mine / (mine + 1 - weights[bucket])
        new = np.clip((np.bincount(bucket, share, BUCKETS) + 0.5) / total, 1e-6, 1 - 1e-6)
        moved, weights = np.abs(new - weights).max(), new
        if moved < 1e-7:
            break
    return weights


def interpolated(block: Block, counts: list[np.ndarray], seen: Seen, weights: list[np.ndarray]) -> np.ndarray:
    """Probability of each token under the orders that have weights; a context that was never seen says nothing."""
    p = np.full(len(counts[0]), 1 / (seen.distinct + 1))
    for a, (known, bucket, own) in zip(weights, block.estimates(counts, seen), strict=False):
        share = np.where(known, a[bucket], 0.0)
        p = share * own + (1 - share) * p
    return p


def fitted(dev: DataFrame, shards: int, order: int, seen: Seen) -> list[np.ndarray]:
    """Weights of the orders from 1, each learned on top of those below; dev: blocks with their answers."""
    weights: list[np.ndarray] = []
    for k in range(1, order + 1):

        @tidied
        def gather(batches: Iterator[pa.RecordBatch], k: int = k, weights: tuple = tuple(weights)) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for row in batch.to_pylist():
                    block = Block(row, shards, order)
                    counts = block.answered(row["answers"], "kept", k)
                    below = interpolated(block, counts, seen, list(weights))
                    known, bucket, own = list(block.estimates(counts, seen))[k - 1]
                    code, n = np.unique((bucket * CELLS + cell_of(own / below))[known], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(code, pa.int64()), pa.array(n, pa.int64())], ["cell", "n"])

        cells = dev.mapInArrow(gather, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n"))
        weights.append(learn_weights([tuple(r) for r in cells.collect()]))  # BUCKETS * CELLS rows at most
    return weights


def score_texts(docs: DataFrame, train: Column, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER) -> DataFrame:
    """doc_id, n_tokens, n_known, train_tokens, base_score, score for each row of docs.

    ``train`` tells, from docs' columns, which rows the model learns from. Tokens
    are the words, A-Z lower-cased, and one end. ``base_score`` is the unigram
    sum with 0.1 added to each count; ``score`` is the interpolated model's log10
    probability, from n-grams up to ``order``. A null text is an empty one: it has
    the end alone. Rows are texts of their own, whatever their ids, and repeated
    rows count each. Without training rows all tokens are equally likely; with
    none put aside weights keep their start. An empty table gives an empty result.
    """
    if order < 1:
        raise ValueError("order is 1 or more")
    marked = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.coalesce(train, F.lit(False)).alias("train"), put_aside(F.col(id_col)).alias("aside"))
    marked = marked.select("doc_id", "text", "train", (F.col("train") & F.col("aside")).alias("dev"))
    blocks = written(blocks_of(marked), "blocks")
    kept = F.when(~F.col("dev"), 1).otherwise(0)
    sums = blocks.agg(F.sum("n_tokens"), F.sum("n_train"), F.sum("n_docs"), F.sum(kept * F.col("n_train")), F.sum(kept * F.col("n_docs"))).first()
    tokens, n_all, docs_all, n_kept, docs_kept = (int(x or 0) for x in sums)
    shards = max(1, -(-tokens // SHARD_TOKENS))
    # short n-grams first and then the longest by itself, so that their exchanges don't add up
    passes = [list(range(1, order)), [order]] if order > 1 else [[1]]
    tables = [totals_of(blocks, kinds, shards) for kinds in passes]
    seen = tables[0].where("kind = 1").agg(F.sum("seen"), F.sum("seen_kept")).first()
    every, part = Seen(n_all, docs_all, int(seen[0] or 0)), Seen(n_kept, docs_kept, int(seen[1] or 0))

    def with_answers(blocks: DataFrame, column: str) -> DataFrame:
        lists = [t.where(F.col(column).isNotNull()).select("block", "kind", "shard", column) for t in tables]
        both = lists[0] if len(lists) == 1 else lists[0].unionByName(lists[1])
        return blocks.join(both.groupBy("block").agg(F.collect_list(F.struct("kind", "shard", column)).alias("answers")), "block")

    dev = written(with_answers(blocks.where("dev"), "kept"), "aside")
    weights = fitted(dev, shards, order, part)

    @tidied
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                block = Block(row, shards, order)
                counts = block.answered(row["answers"], "totals", order)
                p = interpolated(block, counts, every, weights)
                base = np.log10((counts[0] + 0.1) / (every.tokens + 0.1 * (every.distinct + 1)))
                n_known, base, own = (np.add.reduceat(x, block.first) for x in ((counts[0] > 0).astype(np.int64), base, np.log10(p)))
                columns = [block.doc_id, block.size, n_known, [every.tokens] * len(block.size), base, own]
                kinds = [*[pa.int64()] * 4, pa.float64(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], ["doc_id", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    scored = with_answers(blocks, "totals").mapInArrow(score, "doc_id long, n_tokens long, n_known long, train_tokens long, base_score double, score double")
    scored = written(scored, "scores")
    dropped(blocks, dev, *tables)
    return scored
