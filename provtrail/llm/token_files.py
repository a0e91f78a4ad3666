"""Token-ID files: independent zstandard frames with a trailing seek table.

Layout of a file, little-endian:

* frames: each a zstandard frame (with its own content checksum) of the ids of
  whole documents as unsigned 32-bit integers;
* a zstandard frame with the document table: doc_id (int64), 1 if there is none
  (uint8), number of ids (uint32), each as a column;
* the seek table as a skippable frame (magic 0x184D2A5E): for each frame its
  stored size, raw size, crc32 of the raw bytes and number of documents, all
  uint32; then stored size of the document table (uint32), number of frames
  (uint32) and the mark TIDS.

A reader takes the tail, the two tables and then only the frames that hold the
documents asked for. Files are written to a name of the attempt and renamed, so
a task that runs again replaces its file by an equal one.
"""

from __future__ import annotations

import json
import os
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import WordSplitter, check_model, chunks, slices
from .common import dropped, new_path, text_of, tidied, written

MAGIC, MARK = 0x184D2A5E, b"TIDS"
#: Raw bytes after which a frame ends; a longer document has a frame of its own.
FRAME_BYTES = 1 << 20
#: Ids or documents after which a file ends, so that its tables stay small.
FILE_IDS, FILE_DOCS = 1 << 26, 1 << 19
#: Chunks of text, and words, whose ids a worker keeps, about 200 bytes each.
CACHE_CHUNKS, CACHE_WORDS = 250_000, 300_000


class Writer:
    """Writes documents one after another to a binary file object."""

    def __init__(self, out, frame_bytes: int = FRAME_BYTES, level: int = 3):
        self.out, self.frame_bytes = out, frame_bytes
        self.pack = zstandard.ZstdCompressor(level=level, write_checksum=True, write_content_size=True)
        self.frames: list[tuple[int, int, int, int]] = []
        self.docs: list[tuple[int, int, int]] = []
        self.open: list[bytes] = []
        self.size = 0

    def add(self, doc_id: int | None, raw: bytes) -> None:
        """raw: the ids as little-endian unsigned 32-bit integers."""
        self.docs.append((doc_id or 0, doc_id is None, len(raw) // 4))
        self.open.append(raw)
        self.size += len(raw)
        if self.size >= self.frame_bytes:
            self._end_frame()

    def _end_frame(self) -> None:
        if self.open:
            raw = b"".join(self.open)
            stored = self.pack.compress(raw)
            self.out.write(stored)
            self.frames.append((len(stored), len(raw), zlib.crc32(raw), len(self.open)))
            self.open, self.size = [], 0

    def close(self) -> None:
        self._end_frame()
        ids, none, sizes = (np.array([d[k] for d in self.docs], t) for k, t in enumerate(("<i8", "u1", "<u4")))
        table = self.pack.compress(ids.tobytes() + none.tobytes() + sizes.tobytes())
        self.out.write(table)
        seek = b"".join(struct.pack("<4I", *f) for f in self.frames) + struct.pack("<2I", len(table), len(self.frames)) + MARK
        self.out.write(struct.pack("<2I", MAGIC, len(seek)) + seek)


class Reader:
    """Random access to a file that ``Writer`` made; ``source`` can seek."""

    def __init__(self, source):
        self.source = source
        source.seek(0, os.SEEK_END)
        end = source.tell()
        table_size, n, mark = struct.unpack("<2I4s", self._at(end - 12, 12))
        if mark != MARK:
            raise ValueError("no seek table at the end of the file")
        seek_at = end - 12 - 16 * n
        entries = np.frombuffer(self._at(seek_at, 16 * n), "<u4").reshape(n, 4).astype(np.int64)
        self.stored, self.raw, self.crc, self.count = entries.T
        self.offset = np.r_[0, np.cumsum(self.stored)]
        raw = zstandard.ZstdDecompressor().decompress(self._at(seek_at - 8 - table_size, table_size))
        docs = len(raw) // 13
        self.ids = np.frombuffer(raw, "<i8", docs)
        self.none = np.frombuffer(raw, "u1", docs, 8 * docs).astype(bool)
        self.sizes = np.frombuffer(raw, "<u4", docs, 9 * docs).astype(np.int64)
        self.first = np.r_[0, np.cumsum(self.count)]  # document at which each frame starts

    def _at(self, offset: int, size: int) -> bytes:
        self.source.seek(offset)
        return self.source.read(size)

    def frame(self, k: int) -> bytes:
        raw = zstandard.ZstdDecompressor().decompress(self._at(int(self.offset[k]), int(self.stored[k])), max_output_size=int(self.raw[k]))
        if zlib.crc32(raw) != self.crc[k]:
            raise ValueError(f"frame {k} is damaged")
        return raw

    def documents(self, wanted: set[int] | None = None) -> Iterator[tuple[int | None, np.ndarray]]:
        """(doc_id, ids) in the file's order; with ``wanted`` only frames that hold these doc_ids are read."""
        for k in range(len(self.stored)):
            i, j = int(self.first[k]), int(self.first[k + 1])
            pick = [d for d in range(i, j) if wanted is None or (not self.none[d] and int(self.ids[d]) in wanted)]
            if pick:
                raw, ends = self.frame(k), np.cumsum(self.sizes[i:j])
                for d in pick:
                    end, size = int(ends[d - i]), int(self.sizes[d])
                    yield (None if self.none[d] else int(self.ids[d])), np.frombuffer(raw, "<u4", size, 4 * (end - size))


class LibraryEncoder(dict):
    """Maps a chunk to its ids as bytes, by the tokenizers library's model on its words.

    Chunks and words that come early, the common ones among them, are kept;
    others are encoded again when they come again.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        check_model(spec)
        library = Tokenizer.from_file(path)
        self.splitter, self.tokenize = WordSplitter(spec, library), library.model.tokenize
        self.words: dict[str | int, bytes] = {i: struct.pack("<I", i) for i in self.splitter.special.values()}

    def word(self, word: str) -> bytes:
        ids = b"".join([t.id.to_bytes(4, "little") for t in self.tokenize(word)])
        if len(self.words) < CACHE_WORDS:
            self.words[word] = ids
        return ids

    def __missing__(self, chunk: str) -> bytes:
        known = self.words.get
        ids = b"".join([known(w) or self.word(w) for w in self.splitter.words(chunk)])
        if len(self) < CACHE_CHUNKS:
            self[chunk] = ids
        return ids

    def encode(self, text: str | None, end_id: int) -> bytes:
        """Ids of the text and the end as little-endian unsigned 32-bit integers; None is an empty text."""
        return b"".join(map(self.__getitem__, chunks(text))) + struct.pack("<I", end_id)


_encoders: dict[str, LibraryEncoder] = {}


def encoder(path: str) -> LibraryEncoder:
    if path not in _encoders:
        _encoders[path] = LibraryEncoder(path)
    return _encoders[path]


def write_files(
    docs: DataFrame,
    path: str,
    folder: str | None = None,
    id_col: str = "doc_id",
    text_col: str = "text",
    end_id: int = 1,
    file_ids: int = FILE_IDS,
    file_docs: int = FILE_DOCS,
) -> DataFrame:
    """Encode all texts and write them in ascending doc_id order; a row for each file: part, seq, file, n_docs, n_ids, start.

    The files cover ascending ranges; ``start`` is the number of ids in the files
    before. Null doc_ids come first, a null text is an empty one, rows that share a
    doc_id are ordered by their text, and many of them are split by its first
    characters. Other columns play no part; an empty table makes no file.
    """
    spark = docs.sparkSession
    folder = folder or new_path(spark, "tokens")
    docs = text_of(docs, id_col, text_col).withColumn("doc_id", F.col("doc_id").cast("long"))
    ordered = docs.repartitionByRange("doc_id", F.substring("text", 1, 64)).sortWithinPartitions("doc_id", "text")

    @tidied
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        files, at = pafs.FileSystem.from_uri(folder)
        files.create_dir(at, recursive=True)
        part, attempt = context.partitionId(), context.taskAttemptId()
        own, enc = f"{at}/_attempt-{part}-{attempt}", encoder(path)
        made: dict[str, list] = {c: [] for c in ("part", "seq", "file", "n_docs", "n_ids")}
        documents = ((i, enc.encode(t, end_id)) for whole in batches for batch in slices(whole, "text", 8_000_000) for i, t in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True))
        head = next(documents, None)
        while head is not None:
            seq, n_docs, n_ids = len(made["part"]), 0, 0
            with files.open_output_stream(own) as out:
                writer = Writer(out)
                while head is not None and n_docs < file_docs and n_ids < file_ids:
                    writer.add(*head)
                    n_docs, n_ids = n_docs + 1, n_ids + len(head[1]) // 4
                    head = next(documents, None)
                writer.close()
            name = f"part-{part:06d}-{seq:04d}.tids"
            files.move(own, f"{at}/{name}")
            for c, v in zip(made, (part, seq, f"{folder}/{name}", n_docs, n_ids), strict=True):
                made[c].append(v)
        if made["part"]:
            yield pa.RecordBatch.from_pydict(made)

    files = written(ordered.mapInArrow(write, "part long, seq long, file string, n_docs long, n_ids long"), "manifest")
    start, rows = 0, []
    for r in files.orderBy("part", "seq").collect():  # one row for each file
        rows.append((r.part, r.seq, r.file, r.n_docs, r.n_ids, start))
        start += r.n_ids
    dropped(files)
    return spark.createDataFrame(rows, "part long, seq long, file string, n_docs long, n_ids long, start long")


def _opened(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[Reader, int]]:
    """A reader of each file of the manifest, and its start."""
    for batch in batches:
        for name, base in zip(batch.column("file").to_pylist(), batch.column("start").to_pylist(), strict=True):
            files, at = pafs.FileSystem.from_uri(name)
            with files.open_input_file(at) as source:
                yield Reader(source), base


def _dealt(manifest: DataFrame) -> DataFrame:
    return manifest.repartition(max(1, manifest.count()), "file").select("file", "start")


def read_files(manifest: DataFrame, wanted: set[int] | None = None) -> DataFrame:
    """doc_id, start, ids of every document in the files, or of the wanted ones."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for reader, base in _opened(batches):
            starts = base + np.r_[0, np.cumsum(reader.sizes)]
            for k in range(len(reader.stored)):
                i, j = int(reader.first[k]), int(reader.first[k + 1])
                pick = [d for d in range(i, j) if wanted is None or (not reader.none[d] and int(reader.ids[d]) in wanted)]
                if not pick:
                    continue
                flat = np.frombuffer(reader.frame(k), "<u4")
                ends = np.cumsum(reader.sizes[i:j])
                values = [flat[ends[d - i] - reader.sizes[d] : ends[d - i]] for d in pick]
                offsets = np.r_[0, np.cumsum([len(v) for v in values])].astype(np.int32)
                ids = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(values).astype(np.int32)))
                names = pa.array([None if reader.none[d] else int(reader.ids[d]) for d in pick], pa.int64())
                yield pa.RecordBatch.from_arrays([names, pa.array(starts[pick].astype(np.int64)), ids], ["doc_id", "start", "ids"])

    return _dealt(manifest).mapInArrow(read, "doc_id long, start long, ids array<int>")


def digest_files(manifest: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the files' frames."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for reader, base in _opened(batches):
            for k in range(len(reader.stored)):
                i, j = int(reader.first[k]), int(reader.first[k + 1])
                raw, sizes = memoryview(reader.frame(k)), reader.sizes[i:j]
                ends = np.cumsum(sizes)
                crc = [zlib.crc32(raw[4 * int(e - s) : 4 * int(e)]) for e, s in zip(ends, sizes, strict=True)]
                names = pa.array(reader.ids[i:j], pa.int64(), mask=reader.none[i:j])
                columns = [names, pa.array(base + ends - sizes), pa.array(sizes), pa.array(crc, pa.int64())]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "start", "n_tokens", "ids_crc32"])
                base += int(sizes.sum())

    return _dealt(manifest).mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
