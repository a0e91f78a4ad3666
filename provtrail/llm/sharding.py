"""Sharding by histogram sort.

Documents are ordered by (hash of the text, doc_id, row number), so equal texts
lie side by side and any group, repeated rows and rows without id too, can be
split between two rows. The row number is given once and stored with the key,
so a task that runs again finds the same. Each round counts, over all
partitions, the exact bytes and rows between candidate boundaries, and sets new
candidates inside the interval of each splitter that isn't within tolerance yet.
The rows move once, when all splitters are known.

A shard is cut into several ranges by further splitters, so no task has a whole
shard; the exact counts below each range give the slots.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import text_of, written

SIGN = 1 << 63
#: Bytes of a key: hash, doc_id and row number.
WIDTH = 24
#: Candidate boundaries for each open splitter and round, and the most in a round.
PROBES, MOST_PROBES = 64, 8192


def codes(*columns: np.ndarray) -> np.ndarray:
    """Signed 64-bit columns as byte strings in the order of the rows."""
    rows = np.empty((len(columns[0]), len(columns)), ">u8")
    for k, column in enumerate(columns):
        rows[:, k] = column.astype(np.int64).view(np.uint64) ^ np.uint64(SIGN)
    return rows.reshape(-1).view(f"S{8 * len(columns)}")


def code(value: int) -> bytes:
    return value.to_bytes(WIDTH, "big")


def _counted(batches: Iterator[pd.DataFrame], bounds: list[int]) -> Iterator[pd.DataFrame]:
    """Bytes, rows, least and largest key of a partition between the boundaries."""
    probes = np.array([code(b) for b in bounds], f"S{WIDTH}")
    total: dict[int, list] = {}
    for pdf in batches:
        if not len(pdf):
            continue
        key = codes(*(pdf[c].to_numpy() for c in ("h", "d", "r")))
        order = np.argsort(key, kind="stable")
        key, size = key[order], pdf["size"].to_numpy()[order]
        slot = np.searchsorted(probes, key, side="right")
        cuts = np.r_[0, np.flatnonzero(np.diff(slot)) + 1, len(slot)]
        sums = np.add.reduceat(size, cuts[:-1])
        for k, (i, j) in enumerate(zip(cuts, cuts[1:], strict=False)):
            low, high = (bytes(key[x]).ljust(WIDTH, b"\0") for x in (i, j - 1))
            had = total.setdefault(int(slot[i]), [0, 0, low, high])
            had[:] = had[0] + int(sums[k]), had[1] + int(j - i), min(had[2], low), max(had[3], high)
    if total:
        yield pd.DataFrame([(k, *v) for k, v in total.items()], columns=["slot", "bytes", "n", "low", "high"])


def histogram(keys: DataFrame, bounds: list[int]) -> list[tuple[int, int, int, int, int]]:
    """For each interval between boundaries that has rows: (slot, bytes, rows, least key, largest key)."""
    found = keys.mapInPandas(partial(_counted, bounds=bounds), "slot long, bytes long, n long, low binary, high binary")
    found = found.groupBy("slot").agg(F.sum("bytes"), F.sum("n"), F.min("low"), F.max("high"))
    return sorted((r[0], r[1], r[2], int.from_bytes(r[3], "big"), int.from_bytes(r[4], "big")) for r in found.collect())


def splitters(keys: DataFrame, parts: int, finer: int, tolerance: float) -> list[tuple[int, int, int]]:
    """parts * finer - 1 boundaries as (key, bytes below, rows below), ascending.

    Every ``finer``-th is within the tolerance (a share of a part) or half a unit
    of its target, or as near as a boundary between two rows can be; the others
    within a quarter of their share.
    """
    cells = histogram(keys, [])
    if not cells:
        return []
    _, total, n, low, high = cells[0]
    pieces = parts * finer
    targets = [total * k / pieces for k in range(1, pieces)]
    allowed = [max(0.5, tolerance * total / parts if k % finer == 0 else 0.25 * total / pieces) for k in range(1, pieces)]
    # an interval: (key, bytes below, rows below) at both ends
    at = [((low, 0, 0), (high + 1, total, n)) for _ in targets]
    while True:
        open_ = [k for k, (a, b) in enumerate(at) if min(targets[k] - a[1], b[1] - targets[k]) > allowed[k] and b[0] - a[0] > 1]
        if not open_:
            return [min(ends, key=lambda e: abs(e[1] - t)) for ends, t in zip(at, targets, strict=True)]
        each = max(2, min(PROBES, MOST_PROBES // len(open_)))
        bounds = {a + (b - a) * i // (each + 1) for (a, _, _), (b, _, _) in (at[k] for k in open_) for i in range(each + 2)}
        known, below, rows = [(low, 0, 0)], 0, 0
        for _, size, count, least, most in histogram(keys, sorted(bounds)):
            known.append((least, below, rows))
            below, rows = below + size, rows + count
            known.append((most + 1, below, rows))
        for k in open_:
            inside = [e for e in known if at[k][0][0] <= e[0] <= at[k][1][0]] + list(at[k])
            at[k] = (
                max((e for e in inside if e[1] <= targets[k]), key=lambda e: (e[1], e[0])),
                min((e for e in inside if e[1] >= targets[k]), key=lambda e: (e[1], e[0])),
            )
            if at[k][0][0] >= at[k][1][0]:
                at[k] = (at[k][1], at[k][1])


def assign_shards(
    docs: DataFrame,
    shards: int = 16,
    law: str = "bytes",
    id_col: str = "doc_id",
    text_col: str = "text",
    tolerance: float = 0.001,
    ranges: int | None = None,
    with_text: bool = True,
) -> DataFrame:
    """doc_id, text, size, text_crc32, law, shard, slot, grown_shard for each row of docs.

    ``law`` is ``bytes`` (shards have equal bytes within the tolerance, or as near
    as whole rows allow) or ``rows`` (counts at most one apart). Size is the text's
    bytes in UTF-8 plus 1, so 1 for a null text, whose crc32 is 0. Slots count from
    0 in the order of (hash of the text, doc_id, row), nulls as the least doc_id.
    Both laws hold whatever repeats: rows that agree in text and doc_id, or have no
    doc_id, are told apart by a row number. An empty table gives an empty result.
    ``with_text`` false leaves the texts out, so only keys are stored and moved.
    """
    if law not in ("bytes", "rows"):
        raise ValueError("law is bytes or rows")
    spark = docs.sparkSession
    raw = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    rows = text_of(docs, id_col, text_col).select(
        "doc_id",
        *(["text"] if with_text else []),
        (F.octet_length(raw) + 1).cast("long").alias("size"),
        F.crc32(raw).alias("text_crc32"),
        F.xxhash64(F.coalesce("text", F.lit(""))).alias("h"),
        F.coalesce(F.expr("try_cast(doc_id AS bigint)"), F.lit(-SIGN)).alias("d"),
        F.monotonically_increasing_id().alias("r"),
    )
    rows = written(rows, "rows")
    keys = rows.select("h", "d", "r", "size" if law == "bytes" else F.lit(1).cast("long").alias("size"))
    finer = ranges or max(1, -(-int(spark.conf.get("spark.sql.shuffle.partitions")) // shards))
    cuts = splitters(keys, shards, finer, tolerance if law == "bytes" else 0.0)
    edges = np.array([code(key) for key, _, _ in cuts], f"S{WIDTH}")
    rows_below = np.array([0] + [n for _, _, n in cuts], np.int64)

    @F.pandas_udf("struct<piece:int,shard:int,base:long>")
    def place(h: pd.Series, d: pd.Series, r: pd.Series) -> pd.DataFrame:
        piece = np.searchsorted(edges, codes(h.to_numpy(), d.to_numpy(), r.to_numpy()), side="right")
        shard = piece // finer
        return pd.DataFrame({"piece": piece.astype(np.int32), "shard": shard.astype(np.int32), "base": rows_below[piece] - rows_below[shard * finer]})

    rank = F.row_number().over(Window.partitionBy("at.piece").orderBy("h", "d", "r"))
    return rows.withColumn("at", place("h", "d", "r")).select(
        "doc_id",
        *(["text"] if with_text else []),
        "size",
        "text_crc32",
        F.lit(law).alias("law"),
        F.col("at.shard").alias("shard"),
        (F.col("at.base") + rank - 1).alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )
