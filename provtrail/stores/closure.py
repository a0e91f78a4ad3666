"""Transitive closure of pairs (trace_id, src, dst).

``seminaive`` extends the newest pairs by one edge each round, so it takes as many
rounds as the longest path; ``doubling`` joins the closure with itself and takes
the logarithm of that; ``grouped`` closes whole traces in one pass with bit sets
and holds n * n / 8 bytes for n nodes, so it is for traces below a size, and its
pairs leave in batches;
``auto`` closes traces up to that size in groups and the others by doubling.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.io import cut
from .bytrace import OUT_ROWS, by_trace, coded, packed_of

PAIR = ["trace_id", "src", "dst"]
STRATEGIES = ("auto", "seminaive", "doubling", "grouped")
#: Immediate pairs of a trace that one task closes: its nodes, twice as many at most, take 200 MB of bits.
GROUPED_PAIRS = 20_000
#: Words of 64 nodes up to which traces are closed together; bits that a larger trace takes at a time, in bytes.
SMALL_WORDS, BLOCK_BYTES = 4, 200_000_000


def close_arrays(src: np.ndarray, dst: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Closure of numbered pairs as arrays; see ``closed_parts``."""
    none = np.zeros(0, np.int64)
    parts = [(none, none), *closed_parts(src, dst, n)]
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def closed_parts(src: np.ndarray, dst: np.ndarray, n: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Closure of numbered pairs as arrays, part by part; cycles are allowed. A node reaches itself only on a cycle.

    Targets are taken in blocks, so that the bits never exceed ``BLOCK_BYTES``.
    """
    block = max(8, BLOCK_BYTES // max(n, 1) * 8)
    for low in range(0, n, block):
        yield from _close_block(src, dst, n, low, min(n, low + block))


def reach_block(src: np.ndarray, dst: np.ndarray, n: int, low: int, high: int) -> np.ndarray:
    """Which of the nodes from low up to high each node reaches, as packed bits."""
    width = (high - low + 7) // 8
    below = [[] for _ in range(n)]
    degree = np.zeros(n, np.int64)
    for s, d in zip(src.tolist(), dst.tolist(), strict=True):
        below[s].append(d)
        degree[s] += 1
    reach = np.zeros((n, width), np.uint8)
    above = [[] for _ in range(n)]
    for s, d in zip(src.tolist(), dst.tolist(), strict=True):
        above[d].append(s)
    order = [v for v in range(n) if degree[v] == 0]
    for v in order:  # grows while it is read: nodes whose targets are all done
        for s in above[v]:
            degree[s] -= 1
            if degree[s] == 0:
                order.append(s)
    bit = [((d - low) >> 3, np.uint8(128 >> ((d - low) & 7))) if low <= d < high else None for d in range(n)]

    def step(v: int) -> None:
        for d in below[v]:
            reach[v] |= reach[d]
            if bit[d] is not None:
                reach[v, bit[d][0]] |= bit[d][1]

    for v in order:
        step(v)
    left = sorted(set(range(n)) - set(order))
    while left:  # only cycles and what leads to them
        before = reach[left].copy()
        for v in left:
            step(v)
        if (reach[left] == before).all():
            break
    return reach


def _close_block(src: np.ndarray, dst: np.ndarray, n: int, low: int, high: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    reach = reach_block(src, dst, n, low, high)
    starts = np.bincount(src, minlength=n) > 0
    out_src, out_dst, held = [], [], 0
    for v in range(n):
        if starts[v]:
            hit = low + np.flatnonzero(np.unpackbits(reach[v])[: high - low])
            out_src.append(np.full(len(hit), v))
            out_dst.append(hit)
            held += len(hit)
        if held >= OUT_ROWS or (v == n - 1 and held):
            yield np.concatenate(out_src), np.concatenate(out_dst)
            out_src, out_dst, held = [], [], 0


@dataclass
class _Local:
    """Nodes of some whole traces by number, those of a trace side by side, and the pairs between them."""

    nodes: np.ndarray  # trace * width + code, sorted
    src: np.ndarray
    dst: np.ndarray
    begin: np.ndarray  # first node of each node's trace
    size: np.ndarray  # nodes of each node's trace

    @classmethod
    def of(cls, trace: np.ndarray, src: np.ndarray, dst: np.ndarray, width: int) -> _Local:
        nodes, code = np.unique(np.r_[trace * width + src, trace * width + dst], return_inverse=True)
        _, first, at, n = np.unique(nodes // width, return_index=True, return_inverse=True, return_counts=True)
        return cls(nodes, code[: len(src)], code[len(src) :], first[at], n[at])


def _bits(x: _Local, words: int, doubling: bool) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, their targets as bits of ``words`` words) in traces that have that many words of nodes."""
    mine = (x.size[x.src] + 63) // 64 == words
    src, dst = x.src[mine], x.dst[mine]
    order = np.argsort(src, kind="stable")
    src, dst = src[order], dst[order]
    at, start, row_of = (*np.unique(src, return_index=True), np.full(len(x.nodes), -1))
    row_of[at] = np.arange(len(at))
    local = dst - x.begin[dst]
    reach = np.zeros((len(at), words), np.uint64)
    np.bitwise_or.at(reach, (np.searchsorted(at, src), local >> 6), np.uint64(1) << (local & 63).astype(np.uint64))
    further = row_of[dst] >= 0
    below, above = row_of[dst[further]], np.searchsorted(at, src[further])
    while len(above):
        if doubling:  # every target so far is a step
            above, local = _unpacked(reach, slice(None))
            below = row_of[x.begin[at[above]] + local]
            above, below = above[below >= 0], below[below >= 0]
        into, start = np.unique(above, return_index=True)
        new = reach[into] | np.bitwise_or.reduceat(reach[below], start, axis=0)
        changed = (new != reach[into]).any(axis=1)
        if not changed.any():
            break
        reach[into[changed]] = new[changed]
    return at, reach


def _unpacked(reach: np.ndarray, rows: slice) -> tuple[np.ndarray, np.ndarray]:
    return np.nonzero(np.unpackbits(reach[rows].view(np.uint8), axis=1, bitorder="little"))


def _parts(x: _Local) -> tuple[list[int], list[tuple[np.ndarray, np.ndarray, int, int]]]:
    """Numbers of words of the small traces, and (src, dst, n, first node) of each larger one."""
    words = (x.size[x.src] + 63) // 64
    small = [int(w) for w in np.unique(words) if w <= SMALL_WORDS]
    at = np.flatnonzero(words > SMALL_WORDS)
    at = at[np.argsort(x.begin[x.src[at]], kind="stable")]
    begin = x.begin[x.src[at]]
    cuts = np.r_[0, np.flatnonzero(np.diff(begin)) + 1, len(at)] if len(at) else []
    large = [(x.src[at[i:j]] - begin[i], x.dst[at[i:j]] - begin[i], int(x.size[x.src[at[i]]]), int(begin[i])) for i, j in zip(cuts, cuts[1:], strict=False)]
    return small, large


def close_codes(trace: np.ndarray, src: np.ndarray, dst: np.ndarray, width: int, doubling: bool = False) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Closure (trace, src, dst) of numbered pairs of whole traces, part by part; small traces are closed together."""
    if not len(src):
        return
    x = _Local.of(trace, src, dst, width)
    small, large = _parts(x)
    for words in small:
        at, reach = _bits(x, words, doubling)
        step = max(1, OUT_ROWS // (8 * words))
        for k in range(0, len(at), step):
            row, local = _unpacked(reach, slice(k, k + step))
            s = at[k + row]
            d = x.begin[s] + local
            yield x.nodes[s] // width, x.nodes[s] % width, x.nodes[d] % width
    for s, d, n, first in large:
        for a, b in closed_parts(s, d, n):
            yield x.nodes[first + a] // width, x.nodes[first + a] % width, x.nodes[first + b] % width


def count_codes(trace: np.ndarray, src: np.ndarray, dst: np.ndarray, width: int, traces: int, doubling: bool = False) -> np.ndarray:
    """How many pairs the closure of each trace has, without making them where the traces are small."""
    out = np.zeros(traces, np.int64)
    if not len(src):
        return out
    x = _Local.of(trace, src, dst, width)
    small, large = _parts(x)
    for words in small:
        at, reach = _bits(x, words, doubling)
        np.add.at(out, x.nodes[at] // width, np.bitwise_count(reach).sum(axis=1).astype(np.int64))
    for s, d, n, first in large:
        out[x.nodes[first] // width] += sum(len(a) for a, _ in closed_parts(s, d, n))
    return out


@dataclass(frozen=True)
class _Counted:
    doubling: bool

    def __call__(self, table: pa.Table) -> Iterator[pa.Table]:
        traces, (trace,) = coded(table.column("trace_id"))
        names, (src, dst) = coded(table.column("src"), table.column("dst"))
        ok = (trace >= 0) & (src >= 0) & (dst >= 0)
        n = count_codes(trace[ok], src[ok], dst[ok], max(len(names), 1), len(traces), self.doubling)
        yield pa.table({"trace_id": traces.take(pa.array(np.flatnonzero(n))), "n_pairs": pa.array(n[n > 0])})


def counts(pairs: DataFrame, strategy: str = "auto") -> DataFrame:
    """(trace_id, n_pairs) of the closure. Packed pairs are closed and counted inside tasks, by edges or by doubling."""
    if packed_of(pairs) is None:
        return closure(pairs, strategy).groupBy("trace_id").agg(F.count("*").alias("n_pairs"))
    return by_trace(pairs, 0, _Counted(strategy == "doubling"), "trace_id string, n_pairs long")


def _closed(table: pa.Table) -> Iterator[pa.Table]:
    """Closes each trace of some by itself."""
    traces, (trace,) = coded(table.column("trace_id"))
    names, (s_all, d_all) = coded(table.column("src"), table.column("dst"))
    order = np.argsort(trace, kind="stable")
    s_all, d_all, trace = s_all[order], d_all[order], trace[order]
    cuts = np.r_[0, np.flatnonzero(np.diff(trace)) + 1, len(trace)]
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

    def joined() -> pa.Table:
        t, s, d = (np.concatenate([x[k] for x in out]) for k in range(3))
        return pa.table({"trace_id": traces.take(pa.array(t)), "src": names.take(pa.array(s)), "dst": names.take(pa.array(d))})

    for i, j in zip(cuts, cuts[1:], strict=False):
        local, code = np.unique(np.r_[s_all[i:j], d_all[i:j]], return_inverse=True)
        for s, d in closed_parts(code[: j - i], code[j - i :], len(local)):
            out.append((np.full(len(s), trace[i]), local[s], local[d]))
            if sum(len(x[0]) for x in out) >= OUT_ROWS:
                yield joined()
                out = []
    if out:
        yield joined()


def _grouped(pairs: DataFrame, total: int) -> DataFrame:
    return by_trace(pairs, total, _closed, "trace_id string, src string, dst string")


def _seminaive(pairs: DataFrame) -> DataFrame:
    done = new = cut(pairs, "closure")
    step = pairs.select("trace_id", F.col("src").alias("dst"), F.col("dst").alias("next"))
    while True:
        more = new.join(step, ["trace_id", "dst"]).select("trace_id", "src", F.col("next").alias("dst")).distinct()
        new = cut(more.join(done, PAIR, "left_anti"), "closure")
        if new.isEmpty():
            return done
        done = done.unionByName(new)


def _doubling(pairs: DataFrame) -> DataFrame:
    done, n = cut(pairs, "closure"), -1
    while True:
        now = done.count()
        if now == n:
            return done
        n = now
        right = done.select("trace_id", F.col("src").alias("dst"), F.col("dst").alias("next"))
        far = done.join(right, ["trace_id", "dst"]).select("trace_id", "src", F.col("next").alias("dst"))
        done = cut(done.unionByName(far).distinct(), "closure")


def closure(pairs: DataFrame, strategy: str = "auto", grouped_pairs: int = GROUPED_PAIRS) -> DataFrame:
    """All (trace_id, src, dst) with a path of one pair or more; duplicates and nulls in pairs are dropped."""
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy is one of {STRATEGIES}")
    pairs = pairs.select(*PAIR).dropna().distinct()
    if strategy in ("seminaive", "doubling"):
        return {"seminaive": _seminaive, "doubling": _doubling}[strategy](pairs)
    sizes = cut(pairs.groupBy("trace_id").agg(F.count("*").alias("n")), "sizes")
    total = sizes.agg(F.sum("n")).first()[0] or 0
    giant = sizes.where(F.col("n") > grouped_pairs).select("trace_id")
    if strategy == "grouped" or giant.isEmpty():
        return _grouped(pairs, total)
    small = _grouped(pairs.join(giant, "trace_id", "left_anti"), total)
    return small.unionByName(_doubling(pairs.join(giant, "trace_id", "left_semi")))
