"""BPE encoding and decoding with a pair occurrence index.

A partition's distinct words are laid end to end as symbols. An index maps each
pair that has a merge rank to all positions where it stands. Active ranks are
taken in ascending order; a rank's positions are merged together and the lists
of the pairs to the left and right are updated. Words known from earlier batches
are looked up, so the work follows the distinct words rather than the text. The
ids of a word are held as bytes, four for each, and places as 32-bit numbers.

The vocabulary file, normaliser and word splitting are the tokenizer file's own.
Texts are cut at blanks, tabs and line feeds first: no normalisation, special
token or word pattern of the file reaches across one, which ``check_model`` tests.
"""

from __future__ import annotations

import heapq
import json
import re
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_of, tidied, trimmed

#: Words kept by a Python worker between batches, about 200 bytes each.
CACHE_WORDS = 150_000
#: Bytes of text that share a pair index; a smaller number takes less memory and more time.
PART_BYTES = 28_000_000


def check_model(spec: dict) -> None:
    """Raise if the file asks for something that this encoder doesn't do."""
    model = spec["model"]
    odd = [k for k in ("dropout", "unk_token", "continuing_subword_prefix", "byte_fallback", "fuse_unk", "ignore_merges") if model.get(k)]
    odd += [k for k in ("decoder", "post_processor") if spec.get(k)]
    odd += [t["content"] for t in spec["added_tokens"] if t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"]]
    if model.get("type", "BPE") != "BPE" or odd:
        raise ValueError(f"not supported: {odd or model['type']}")


def byte_characters() -> list[str]:
    """The character that stands for each byte in a byte-level vocabulary: itself if it can be printed, else the next free one."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    free = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(free)) for b in range(256)]


class WordSplitter:
    """Splits a chunk into the words of a tokenizer file, as byte-level strings.

    Chunks of printable ASCII and Latin-1 letters, which normalisation only
    lower-cases, are split with the file's own pattern here; all others by the
    library.
    """

    PLAIN = re.compile("[!-~\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]*")

    def __init__(self, spec: dict, library):
        self.normalise, self.split = library.normalizer.normalize_str, library.pre_tokenizer.pre_tokenize_str
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.specials = re.compile("(" + "|".join(map(re.escape, self.special)) + ")") if self.special else None
        self.pattern = None
        steps = spec["normalizer"].get("normalizers", [])
        splits = spec["pre_tokenizer"].get("pretokenizers", [])
        known = [x["type"] for x in steps] == ["NFC", "Replace", "Lowercase"] and [x["type"] for x in splits] == ["Split", "ByteLevel"]
        if known and splits[0]["behavior"] == "Removed" and splits[0]["invert"] and not splits[1]["use_regex"] and not splits[1]["add_prefix_space"]:
            self.pattern = regex.compile(splits[0]["pattern"]["Regex"])
        self.as_bytes = {k: c for k, c in enumerate(byte_characters()) if c != chr(k)}

    def words(self, chunk: str) -> list[str | int]:
        """Words, and ids of special tokens."""
        if self.pattern is not None and "<|" not in chunk and self.PLAIN.fullmatch(chunk):
            found = self.pattern.findall(chunk.lower())
            return found if chunk.isascii() else [w.encode().decode("latin-1").translate(self.as_bytes) for w in found]
        out: list[str | int] = []
        for part in self.specials.split(chunk) if self.specials else (chunk,):
            if part in self.special:
                out.append(self.special[part])
            elif part:
                out += [w for w, _ in self.split(self.normalise(part))]
        return out


class PairIndexEncoder:
    """Encodes words of one tokenizer file; see the module's text."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        check_model(spec)
        library = Tokenizer.from_file(path)
        self.splitter = WordSplitter(spec, library)
        vocab = spec["model"]["vocab"]
        suffix = spec["model"].get("end_of_word_suffix") or ""
        special = self.splitter.special
        self.tokens = {i: t for t, i in vocab.items()} | {i: t for t, i in special.items()}
        self.base = len(vocab) + len(special)
        # first symbols of a word: its characters, the last with the suffix; -1 where the vocabulary has none
        self.inner = np.array([vocab.get(chr(c), -1) for c in range(0xD7FF)], np.int32)
        self.final = np.array([vocab.get(chr(c) + suffix, -1) for c in range(0xD7FF)], np.int32)
        merges = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        pairs = np.array([(vocab[a], vocab[b], vocab[a + b]) for a, b in merges], dtype=np.int64).reshape(-1, 3)
        self.left, self.right, self.made = pairs.astype(np.int32).T
        keys = pairs[:, 0] * self.base + pairs[:, 1]
        keys, first = np.unique(keys, return_index=True)  # the first of equal pairs has the lower rank
        self.keys, self.ranks = keys, first.astype(np.int32)
        self.cache: dict[str, bytes] = {"": b""}

    def rank_of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Merge rank of each pair, or -1."""
        if not len(self.keys):
            return np.full(len(left), -1, np.int32)
        key = left.astype(np.int64) * self.base + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], np.int32(-1))

    def merge(self, words: list[str]) -> list[bytes]:
        """Ids of each word, by the pair occurrence index over all of them."""
        code = np.minimum(np.frombuffer("".join(words).encode("utf-32-le"), "<u4"), len(self.inner) - 1)
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        last = np.cumsum(sizes) - 1
        sym = self.inner[code]
        sym[last] = self.final[code[last]]
        if (sym < 0).any():
            sizes = np.bincount(np.repeat(np.arange(len(words)), sizes)[sym >= 0], minlength=len(words))
            sym = sym[sym >= 0]
        n = len(sym)
        ends = np.cumsum(sizes)
        starts = ends - sizes
        nxt, prv = np.arange(1, n + 1, dtype=np.int32), np.arange(-1, n - 1, dtype=np.int32)
        nxt[ends[sizes > 0] - 1] = -1
        prv[starts[sizes > 0]] = -1
        alive = np.ones(n, bool)
        index: dict[int, list[np.ndarray]] = {}
        active: list[int] = []

        def enter(at: np.ndarray) -> None:
            rank = self.rank_of(sym[at], sym[nxt[at]])
            at, rank = at[rank >= 0], rank[rank >= 0]
            if not len(at):
                return
            order = np.argsort(rank, kind="stable")
            at, rank = at[order], rank[order]
            cuts = np.flatnonzero(np.diff(rank)) + 1
            for r, part in zip(rank[np.r_[0, cuts]].tolist(), np.split(at, cuts), strict=True):
                if r in index:
                    index[r].append(part)
                else:
                    index[r] = [part]
                    heapq.heappush(active, r)

        enter(np.flatnonzero(nxt >= 0).astype(np.int32))
        while active:
            r = heapq.heappop(active)
            lists = index.pop(r)
            a, b = self.left[r], self.right[r]
            at = np.unique(np.concatenate(lists)) if len(lists) > 1 else lists[0]
            at = at[alive[at] & (sym[at] == a) & (nxt[at] >= 0)]
            at = at[sym[nxt[at]] == b]
            if a == b and len(at) > 1:  # of overlapping places the leftmost goes first
                taken, last = [], -1
                for p in at.tolist():
                    if p != last:
                        taken.append(p)
                        last = int(nxt[p])
                at = np.array(taken, np.int32)
            if not len(at):
                continue
            gone = nxt[at]
            after = nxt[gone]
            sym[at] = self.made[r]
            alive[gone] = False
            nxt[at] = after
            prv[after[after >= 0]] = at[after >= 0]
            before = prv[at]
            enter(np.unique(np.concatenate([before[before >= 0], at[after >= 0]])))
        ids = sym[alive].tobytes()
        kept = 4 * np.r_[0, np.cumsum(alive)]
        return [ids[i:j] for i, j in zip(kept[starts].tolist(), kept[ends].tolist(), strict=True)]

    def learn(self, new: set[str]) -> dict[str, bytes]:
        """Ids of chunks that the cache doesn't hold."""
        split = {c: self.splitter.words(c) for c in new}
        words = list({w for found in split.values() for w in found if w.__class__ is str})
        ids = dict(zip(words, self.merge(words), strict=True)) if words else {}
        ids |= {i: np.int32(i).tobytes() for i in self.splitter.special.values()}
        return {c: ids[found[0]] if len(found) == 1 else b"".join(map(ids.__getitem__, found)) for c, found in split.items()}

    def prepared(self, texts: Iterable[str | None]) -> dict[str, bytes]:
        """Ids of every chunk in the texts; they go through one pair index together."""
        new: set[str] = set()
        for text in texts:
            new.update(chunks(text))
        more = self.learn(new - self.cache.keys())
        room = CACHE_WORDS - len(self.cache)
        if room >= len(more):
            self.cache.update(more)
            return self.cache
        self.cache.update(list(more.items())[: max(0, room)])
        return self.cache | more

    def encode(self, texts: list[str | None], known: dict[str, bytes] | None = None) -> list[np.ndarray]:
        """Ids of each text; None is an empty one. known: what ``prepared`` gave for them."""
        get = (self.prepared(texts) if known is None else known).__getitem__
        return [np.frombuffer(b"".join(map(get, chunks(t))), np.int32) for t in texts]

    def decode(self, ids: np.ndarray) -> str:
        """Tokens joined with blanks, as for a file without a decoder."""
        get = self.tokens.get
        return " ".join([t for t in map(get, ids.tolist()) if t is not None])


def chunks(text: str | None) -> list[str]:
    return (text or "").replace("\n", " ").replace("\t", " ").split(" ")


def encoded(batches: Iterator[pa.RecordBatch], path: str, part_bytes: int) -> Iterator[tuple[pa.RecordBatch, list[np.ndarray], PairIndexEncoder]]:
    """Small pieces of the batches with their ids; the pair index spans large ones."""
    enc = encoder(path)
    for whole in batches:
        for part in slices(whole, "text", part_bytes):
            known = enc.prepared(t for batch in slices(part, "text", 2_000_000) for t in batch.column("text").to_pylist())
            trimmed()  # of what the index took, before results are made
            for batch in slices(part, "text", 2_000_000):
                yield batch, enc.encode(batch.column("text").to_pylist(), known), enc
            del known
            trimmed()


@lru_cache(maxsize=2)
def encoder(path: str) -> PairIndexEncoder:
    """One encoder for each worker process and file."""
    return PairIndexEncoder(path)


def slices(batch: pa.RecordBatch, text: str, most: int) -> Iterator[pa.RecordBatch]:
    """The batch in pieces of about ``most`` bytes of text, so memory doesn't follow the longest texts."""
    sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(text)), 0)).astype(np.int64)
    groups = np.cumsum(sizes) // most
    edges = [0, *(np.flatnonzero(np.diff(groups)) + 1).tolist(), len(sizes)]
    for i, j in zip(edges, edges[1:], strict=False):
        if j > i:
            yield batch.slice(i, j - i)


def lists(values: list[np.ndarray]) -> pa.Array:
    offsets = np.zeros(len(values) + 1, np.int32)
    offsets[1:] = np.cumsum([len(v) for v in values])
    flat = np.concatenate(values) if values else np.zeros(0, np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.astype(np.int32)))


def round_trip(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", part_bytes: int = PART_BYTES) -> DataFrame:
    """doc_id, ids (array of int), decoded (string) for each row of docs.

    A null text is an empty one: no ids, an empty decoded string. Rows are
    independent, so repeated ids and rows don't matter; other columns play no part.
    """

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, ids, enc in encoded(batches, path, part_bytes):
            decoded = pa.array(map(enc.decode, ids), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), lists(ids), decoded], ["doc_id", "ids", "decoded"])

    docs = text_of(docs, id_col, text_col)
    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, ids array<int>, decoded string")


def encode(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", part_bytes: int = PART_BYTES) -> DataFrame:
    """doc_id, ids: the first half of ``round_trip``."""

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, ids, _ in encoded(batches, path, part_bytes):
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), lists(ids)], ["doc_id", "ids"])

    docs = text_of(docs, id_col, text_col)
    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, ids array<int>")


def decode(encoded: DataFrame, path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """doc_id, decoded for each row with ids (null: an empty string; unknown ids are left out)."""
    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in batches:
            decoded = [enc.decode(np.array(x or [], np.int32)) for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(decoded, pa.string())], ["doc_id", "decoded"])

    encoded = encoded.select(F.col(id_col).alias("doc_id"), F.col(ids_col).cast("array<int>").alias("ids"))
    return encoded.mapInArrow(run, f"doc_id {encoded.schema['doc_id'].dataType.simpleString()}, decoded string")
