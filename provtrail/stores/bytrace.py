"""Work on whole traces inside tasks, many small ones together."""

from __future__ import annotations

import math
import weakref
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass
from typing import Any

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

#: Rows of traces that are worked on together, and rows of a result that leave at once.
CHUNK_ROWS, OUT_ROWS = 100_000, 100_000
#: Most tasks that rows are dealt to for each shuffle partition of the session.
TASKS = 8


def _whole(batches: Iterator[pa.RecordBatch], chunk: int = CHUNK_ROWS) -> Iterator[pa.Table]:
    """Batches sorted by trace_id as tables of whole traces, ``chunk`` rows or more each but the last."""
    held: list[pa.RecordBatch] = []
    n = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        column = batch.column("trace_id")
        begins = pc.index(pc.equal(column, column[-1]), True).as_py()  # of the last trace in the batch
        if n + begins >= chunk and (begins or held[-1].column("trace_id")[-1].as_py() != column[0].as_py()):
            yield pa.Table.from_batches([*held, batch.slice(0, begins)])
            held, n = [], 0
            batch = batch.slice(begins)
        held.append(batch)
        n += batch.num_rows
    if held:
        yield pa.Table.from_batches(held)


#: The first step of a chain takes a table, the last one gives tables.
Step = Callable[[Any], Iterator[Any]]


def _taken(steps: Sequence[Step], table: Any, at: int = 0) -> Iterator[pa.Table]:
    if at == len(steps):
        yield table
        return
    for out in steps[at](table):
        yield from _taken(steps, out, at + 1)


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _runs_of(begins: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Positions in runs that begin and have sizes as given, one run after the other."""
    return np.repeat(begins - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())


@dataclass(frozen=True)
class Alike:
    """Steps on the first of traces with equal rows of whole numbers; what they give stands for each of these traces.

    Sums of hashes find such traces, and all their rows are compared, so traces are
    taken as equal only if they are. The steps get ``chunk`` rows at a time, and one trace at least.
    """

    steps: tuple[Step, ...]
    chunk: int

    def __call__(self, table: pa.Table) -> Iterator[pa.Table]:
        names, (code,) = coded(table.column("trace_id"))
        begins = np.flatnonzero(np.diff(code, prepend=-1))
        sizes = np.diff(np.r_[begins, len(code)])
        like = self._like(table, begins, sizes)
        order = np.argsort(like, kind="stable")
        first, start, n_like = np.unique(like[order], return_index=True, return_counts=True)
        piece = np.cumsum(sizes[first]) // self.chunk
        for k in np.unique(piece):
            here = np.flatnonzero(piece == k)
            some, members = first[here], order[_runs_of(start[here], n_like[here])]
            of = np.repeat(np.arange(len(here)), n_like[here])
            own = names.take(pa.array(code[begins[some]]))
            for out in _taken(self.steps, table.take(pa.array(_runs_of(begins[some], sizes[some])))):
                yield from self._for_each(out, own, names, code[begins[members]], of)

    @staticmethod
    def _like(table: pa.Table, begins: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """The first trace with the same rows as each trace."""
        columns = [np.asarray(table.column(c).combine_chunks()).astype(np.int64) for c in table.column_names if c != "trace_id"]
        place = np.arange(len(table)) - np.repeat(begins, sizes)
        key = mixed(place)
        for c in columns:
            key = mixed(key ^ c.astype(np.uint64))
        _, at, of = np.unique(np.add.reduceat(key, begins), return_index=True, return_inverse=True)
        like = at[of]
        other = np.minimum(np.repeat(begins[like], sizes) + place, len(table) - 1)
        same = np.logical_and.reduce([c == c[other] for c in columns])
        equal = np.logical_and.reduceat(same, begins) & (sizes == sizes[like])
        return np.where(equal, like, np.arange(len(begins)))

    @staticmethod
    def _for_each(out: pa.Table, own: pa.Array, names: pa.Array, members: np.ndarray, of: np.ndarray) -> Iterator[pa.Table]:
        """The rows of out for each member; ``of`` has the place of its trace in ``own``."""
        out = out.combine_chunks()
        row_of = np.asarray(pc.index_in(out.column("trace_id").combine_chunks(), own)).astype(np.int64)
        order = np.argsort(row_of, kind="stable")
        start = np.searchsorted(row_of[order], np.arange(len(own) + 1))
        sizes = np.diff(start)[of]
        block = np.cumsum(sizes) // OUT_ROWS
        cuts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), len(of)]
        for i, j in zip(cuts, cuts[1:], strict=False):
            n = sizes[i:j]
            at = pa.array(order[_runs_of(start[of[i:j]], n)])
            if len(at):
                yield pa.table({c: names.take(pa.array(np.repeat(members[i:j], n))) if c == "trace_id" else out.column(c).take(at) for c in out.column_names})


@dataclass(frozen=True)
class Packed:
    """Rows whose traces lie together, each whole in one partition, and steps that tasks take on them.

    Nothing moves between the steps, so a chain of them costs the one exchange
    that brought the rows together.
    """

    rows: DataFrame
    steps: tuple[Step, ...] = ()
    chunk: int = CHUNK_ROWS

    def then(self, step: Step) -> Packed:
        return Packed(self.rows, (*self.steps, step), self.chunk)

    def alike(self) -> Packed:
        """The same for steps whose result for a trace follows from its rows, but for its name: traces with equal rows are worked on once."""
        return Packed(self.rows, (Alike(self.steps, self.chunk),))

    def frame(self, schema: str) -> DataFrame:
        """What the last step gives; ``packed_of`` finds the steps that made it."""
        steps, chunk = self.steps, self.chunk

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for table in _whole(batches, chunk):
                for out in _taken(steps, table):
                    yield from out.to_batches(max_chunksize=OUT_ROWS)

        made = self.rows.mapInArrow(work, schema)
        _packed[made] = self
        return made


_packed: weakref.WeakKeyDictionary[DataFrame, Packed] = weakref.WeakKeyDictionary()


def packed_of(rows: DataFrame) -> Packed | None:
    """The packed rows and steps behind a table that ``Packed.frame`` made."""
    return _packed.get(rows)


def parts_for(spark: SparkSession, total: int) -> int:
    """How many partitions rows are dealt to by trace; total is about their number."""
    return min(max(1, -(-total // CHUNK_ROWS)), max(64, TASKS * int(spark.conf.get("spark.sql.shuffle.partitions"))))


def by_trace(rows: DataFrame, total: int, run: Step, schema: str, chunk: int = CHUNK_ROWS) -> DataFrame:
    """``run`` on tables of whole traces; rows have a trace_id, total is about their number.

    A task holds one table at a time, so its memory follows the largest trace and
    ``CHUNK_ROWS``, whatever falls to it. Rows that are packed don't move, and need no total.
    """
    if (packed := packed_of(rows)) is not None:
        return packed.then(run).frame(schema)
    parts = parts_for(rows.sparkSession, total)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _whole(batches, chunk):
            for out in run(table):
                yield from out.to_batches(max_chunksize=OUT_ROWS)

    return rows.repartition(parts, "trace_id").sortWithinPartitions("trace_id").mapInArrow(work, schema)


def coded(*columns: pa.ChunkedArray | pa.Array) -> tuple[pa.Array, list[np.ndarray]]:
    """Different values of string columns, and each column as numbers of these; -1 for null."""
    whole = [c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in columns]
    found = pa.concat_arrays([c.cast(pa.string()) for c in whole]).dictionary_encode()
    codes = np.asarray(found.indices.fill_null(-1)).astype(np.int64)
    return found.dictionary, np.split(codes, np.cumsum([len(c) for c in whole])[:-1])


def keyed(trace: np.ndarray, code: np.ndarray, n: int) -> np.ndarray:
    """One number for a value of a trace; n is the number of values."""
    return trace * n + code


def unique_rows(*columns: np.ndarray) -> np.ndarray:
    """Positions of the first of equal rows, in order of their values."""
    key = np.zeros(len(columns[0]), np.int64)
    least, spans = [int(c.min(initial=0)) for c in columns], [int(c.max(initial=0)) - int(c.min(initial=0)) + 1 for c in columns]
    if math.prod(spans) < 2**62:  # one number holds a row
        for c, low, span in zip(columns, least, spans, strict=True):
            key = key * span + (c - low)
        return np.unique(key, return_index=True)[1]
    for c in columns:
        found, code = np.unique(c, return_inverse=True)
        key = key * max(len(found), 1) + code
        key = np.unique(key, return_inverse=True)[1]
    return np.unique(key, return_index=True)[1]


def matches(keys: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions (in keys, in of) of equal values, as an inner join."""
    order = np.argsort(of, kind="stable")
    low, high = (np.searchsorted(of, keys, side, sorter=order) for side in ("left", "right"))
    n = high - low
    at = np.repeat(low - (np.cumsum(n) - n), n) + np.arange(n.sum())
    return np.repeat(np.arange(len(keys)), n), order[at]


def latest(keys: np.ndarray, of: np.ndarray, version: np.ndarray) -> np.ndarray:
    """The largest version that a key has, -1 for none."""
    found, code = np.unique(of, return_inverse=True)
    most = np.full(len(found) + 1, -1, np.int64)
    np.maximum.at(most, code, version)
    at = np.minimum(np.searchsorted(found, keys), max(len(found) - 1, 0))
    return np.where(found[at] == keys, most[at], -1) if len(found) else np.full(len(keys), -1)


class Coded:
    """Some whole traces with numbers for strings: their lineage, nodes with ancestors, firings and deletions.

    Rows are added in arrays, a single number standing for all rows, -1 for null; then ``done``.
    ``kinds`` are types of nodes and actors, if names are ``kind:ordinal``, as many ordinals from 0 for each kind in turn.
    """

    def __init__(self, traces: pa.Array, names: pa.Array, kinds: Sequence[str] = ()):
        self.traces, self.names, self.width, self.kinds = traces, names, max(len(names), 1), list(kinds)
        self._rows: dict[str, list[tuple[np.ndarray, ...]]] = {"edges": [], "nodes": [], "above": [], "firings": [], "deletions": []}
        self._n = 0
        #: Named sets of nodes, as keys.
        self.sets: dict[str, np.ndarray] = {}

    def _add(self, kind: str, trace: np.ndarray, *columns: np.ndarray | int) -> None:
        self._rows[kind].append(tuple(np.broadcast_to(np.asarray(c, np.int64), len(trace)) for c in (trace, *columns)))

    def add_edges(self, trace: np.ndarray, src, inv, dst) -> None:
        self._add("edges", trace, src, inv, dst)

    def add_nodes(self, trace: np.ndarray, node, maker, born, dead, ancestors: list) -> None:
        self._add("nodes", trace, node, maker, born, dead)
        for above in ancestors:
            self._add("above", np.arange(self._n, self._n + len(trace)), above)
        self._n += len(trace)

    def add_firings(self, trace: np.ndarray, inv, read) -> None:
        """Invocations with the latest version they read; they write the one after."""
        self._add("firings", trace, inv, read)

    def add_deletions(self, trace: np.ndarray, node, inv) -> None:
        self._add("deletions", trace, node, inv)

    def done(self) -> Coded:
        got = {k: [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else None for k, parts in self._rows.items()}
        none = np.zeros(0, np.int64)
        self.trace, self.src, self.inv, self.dst = got["edges"] or [none] * 4
        self.node_trace, self.node, self.maker, self.born, self.dead = got["nodes"] or [none] * 5
        #: Ancestors of nodes: the position of the node, and the ancestor.
        self.below, self.above = got["above"] or [none] * 2
        trace, inv, self.read = got["firings"] or [none] * 3
        self.firing, self.wrote = self.key(trace, inv), self.read + 1
        trace, node, inv = got["deletions"] or [none] * 3
        self.gone, self.deleter = self.key(trace, node), self.key(trace, inv)
        return self

    def key(self, trace: np.ndarray, code: np.ndarray) -> np.ndarray:
        return keyed(trace, code, self.width)

    def node_key(self) -> np.ndarray:
        return self.key(self.node_trace, self.node)

    def read_of_edges(self) -> np.ndarray:
        """The version that each edge's invocation read, -1 if it read none."""
        return latest(self.key(self.trace, self.inv), self.firing, self.read)

    def with_edges(self, trace: np.ndarray, src: np.ndarray, inv: np.ndarray, dst: np.ndarray) -> None:
        self.trace, self.src, self.inv, self.dst = trace, src, inv, dst

    def code(self, name: str) -> int:
        """The number of a string that the traces have."""
        at = pc.index(self.names, pa.scalar(name, self.names.type)).as_py()
        if at < 0:
            raise KeyError(name)
        return at

    def of_kind(self, codes: np.ndarray, kind: str, ordinal: int | None = None) -> np.ndarray:
        """Which names have a kind, and an ordinal if one is given. Null has none."""
        size = self.width // len(self.kinds)
        ok = codes // size == (self.kinds.index(kind) if kind in self.kinds else -2)
        return ok if ordinal is None else ok & (codes % size == ordinal)

    def edges(self) -> pa.Table:
        return self.named(self.trace, src=self.src, inv_id=self.inv, dst=self.dst)

    def named(self, trace: np.ndarray, **columns: np.ndarray) -> pa.Table:
        at = lambda x: pa.array(x, pa.int64(), mask=x < 0)
        return pa.table({"trace_id": self.traces.take(pa.array(trace))} | {k: self.names.take(at(v)) for k, v in columns.items()})
