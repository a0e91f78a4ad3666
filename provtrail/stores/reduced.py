"""The reduced-transitive store: dependency sets behind shared pointers, closed between pointers.

P1 (node, ptr) and P2 (ptr, dep) hold each distinct immediate set once. PX (ptr,
reach_ptr) is the closure of "a member of this set has that pointer". The
transitive dependencies of a node are the members of its own set and of all sets
its pointer reaches, so queries are lookups without iteration.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import set_pointer
from ..sources.io import cut
from .bits import Lookups
from .bytrace import by_trace, coded, keyed, matches, packed_of, unique_rows
from .closure import PAIR, close_codes, closure
from .plain import sizes_of


@dataclass(frozen=True)
class Reduced:
    p1: DataFrame  # trace_id, node, ptr
    p2: DataFrame  # trace_id, ptr, dep
    px: DataFrame  # trace_id, ptr, reach_ptr

    def tables(self) -> dict[str, DataFrame]:
        return {"p1": self.p1, "p2": self.p2, "px": self.px}


def split(pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(P1, P2). The pointer is the hash of the sorted set; sets of one pointer are equal unless 128 bits collide, which ``collisions`` finds."""
    sets = pairs.groupBy("trace_id", "dst").agg(F.array_sort(F.collect_set("src")).alias("deps"))
    sets = sets.withColumn("ptr", set_pointer(F.col("deps")))
    p1 = sets.select("trace_id", F.col("dst").alias("node"), "ptr")
    p2 = sets.groupBy("trace_id", "ptr").agg(F.first("deps").alias("deps")).select("trace_id", "ptr", F.explode("deps").alias("dep"))
    return p1, p2


def collisions(pairs: DataFrame) -> DataFrame:
    """Pointers that stand for different sets."""
    sets = pairs.groupBy("trace_id", "dst").agg(F.array_sort(F.collect_set("src")).alias("deps"))
    return sets.groupBy("trace_id", set_pointer(F.col("deps")).alias("ptr")).agg(F.count_distinct("deps").alias("n_sets")).where("n_sets > 1")


def factor(p2: DataFrame) -> tuple[DataFrame, DataFrame]:
    """A further level on common subsets: (P2a: ptr, block; P3: block, dep).

    Dependencies that lie in exactly the same sets form a block, so a set is a
    disjoint union of blocks and one pass finds them.
    """
    member = p2.groupBy("trace_id", "dep").agg(F.array_sort(F.collect_set("ptr")).alias("ptrs")).withColumn("block", set_pointer(F.col("ptrs")))
    p3 = member.select("trace_id", "block", "dep")
    p2a = member.groupBy("trace_id", "block").agg(F.first("ptrs").alias("ptrs")).select("trace_id", F.explode("ptrs").alias("ptr"), "block")
    return p2a, p3


def pointer_graph(p1: DataFrame, p2: DataFrame) -> DataFrame:
    """(trace_id, ptr, reach_ptr): a member of the set behind ptr has the pointer reach_ptr."""
    owner = p1.select("trace_id", F.col("node").alias("dep"), F.col("ptr").alias("reach_ptr"))
    return p2.join(owner, ["trace_id", "dep"]).select("trace_id", "ptr", "reach_ptr").distinct()


def close_pointers(p1: DataFrame, p2: DataFrame, strategy: str = "auto") -> DataFrame:
    graph = pointer_graph(p1, p2).select("trace_id", F.col("ptr").alias("src"), F.col("reach_ptr").alias("dst"))
    return closure(graph, strategy).select("trace_id", F.col("src").alias("ptr"), F.col("dst").alias("reach_ptr"))


def build(pairs: DataFrame, strategy: str = "auto") -> Reduced:
    p1, p2 = split(pairs)
    return Reduced(p1, p2, close_pointers(p1, p2, strategy))


def stored(pairs: DataFrame, strategy: str = "auto") -> Reduced:
    """``build`` with its tables written to the shared folder, as queries read them."""
    p1, p2 = (cut(t, "pointers") for t in split(pairs))
    return Reduced(p1, p2, cut(close_pointers(p1, p2, strategy), "pointers"))


def write(store: Reduced, folder: str) -> None:
    """Parquet, rows of a trace together and sorted by pointer."""
    for name, rows in store.tables().items():
        rows.repartition("trace_id").sortWithinPartitions(*rows.columns).write.parquet(f"{folder}/{name}")


def read(spark: SparkSession, folder: str) -> Reduced:
    return Reduced(*(spark.read.parquet(f"{folder}/{name}") for name in ("p1", "p2", "px")))


def _with_self(store: Reduced) -> DataFrame:
    own = store.p1.select("trace_id", "ptr", F.col("ptr").alias("reach_ptr")).distinct()
    return own.unionByName(store.px)


def ancestors(store: Reduced, nodes: DataFrame) -> DataFrame:
    """(trace_id, node) that the nodes depend on, over any number of steps."""
    ptrs = store.p1.join(nodes.select("trace_id", "node").distinct(), ["trace_id", "node"], "left_semi").select("trace_id", "ptr").distinct()
    far = store.px.join(ptrs, ["trace_id", "ptr"], "left_semi").select("trace_id", F.col("reach_ptr").alias("ptr"))
    sets = ptrs.unionByName(far).distinct()
    return store.p2.join(sets, ["trace_id", "ptr"], "left_semi").select("trace_id", F.col("dep").alias("node")).distinct()


def progeny(store: Reduced, nodes: DataFrame) -> DataFrame:
    """(trace_id, node) that depend on the nodes, over any number of steps."""
    holding = store.p2.join(nodes.select("trace_id", F.col("node").alias("dep")).distinct(), ["trace_id", "dep"], "left_semi").select("trace_id", "ptr").distinct()
    far = store.px.join(holding.withColumnRenamed("ptr", "reach_ptr"), ["trace_id", "reach_ptr"], "left_semi").select("trace_id", "ptr")
    sets = holding.unionByName(far).distinct()
    return store.p1.join(sets, ["trace_id", "ptr"], "left_semi").select("trace_id", "node").distinct()


def exists(store: Reduced, a: DataFrame | None, b: DataFrame | None) -> DataFrame:
    """(trace_id) of traces with a path from a to b: the pointers of b and those whose sets hold some of a meet, or one reaches the other."""
    own = store.p1 if b is None else store.p1.join(b.select("trace_id", "node").distinct(), ["trace_id", "node"], "left_semi")
    own = own.select("trace_id", "ptr").distinct()
    if a is None:
        return own.select("trace_id").distinct()
    holding = store.p2.join(a.select("trace_id", F.col("node").alias("dep")).distinct(), ["trace_id", "dep"], "left_semi").select("trace_id", "ptr").distinct()
    far = store.px.join(own, ["trace_id", "ptr"], "left_semi").join(holding.withColumnRenamed("ptr", "reach_ptr"), ["trace_id", "reach_ptr"], "left_semi")
    return own.join(holding, ["trace_id", "ptr"], "left_semi").select("trace_id").unionByName(far.select("trace_id")).distinct()


def transitive_pairs(store: Reduced) -> DataFrame:
    """The plain closure that the store stands for."""
    sets = _with_self(store).join(store.p2.select("trace_id", F.col("ptr").alias("reach_ptr"), "dep"), ["trace_id", "reach_ptr"])
    by_ptr = sets.select("trace_id", "ptr", "dep").distinct()
    return store.p1.join(by_ptr, ["trace_id", "ptr"]).select("trace_id", F.col("dep").alias("src"), F.col("node").alias("dst"))


def to_pairs(store: Reduced) -> DataFrame:
    """The immediate pairs."""
    return store.p1.join(store.p2, ["trace_id", "ptr"]).select("trace_id", F.col("dep").alias("src"), F.col("node").alias("dst"))


# --- the store of whole traces inside tasks -----------------------------------------------------


def _pointers(trace: np.ndarray, owner: np.ndarray, member: np.ndarray, names: list[str], known: dict[bytes, int], ptrs: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(trace, owner, number of the pointer) of each owner, and which set each sorted row lies in; new pointers go to ``known`` and ``ptrs``."""
    begins = np.flatnonzero(np.r_[True, (np.diff(trace) != 0) | (np.diff(owner) != 0)]) if len(trace) else np.zeros(0, np.int64)
    found = np.zeros(len(begins), np.int64)
    for k, (i, j) in enumerate(zip(begins.tolist(), [*begins[1:].tolist(), len(trace)], strict=True)):
        key = member[i:j].tobytes()
        at = known.get(key)
        if at is None:
            at = known[key] = len(ptrs)
            ptrs.append(hashlib.md5(",".join([names[m] for m in member[i:j].tolist()]).encode()).hexdigest())
        found[k] = at
    return trace[begins], owner[begins], found, np.repeat(np.arange(len(begins)), np.diff(np.r_[begins, len(trace)]))


class InTask:
    """The reduced store of the lineage of some whole traces, as numbers."""

    def __init__(self, table: pa.Table):
        self.traces, (trace,) = coded(table.column("trace_id"))
        names, (src, dst, inv) = coded(table.column("src"), table.column("dst"), table.column("inv_id") if "inv_id" in table.schema.names else table.column("src"))
        # numbers in the order of the strings, so that sets are sorted by number
        self.names = sorted(names.to_pylist(), key=str.encode)
        rank = {name: k for k, name in enumerate(self.names)}
        to = np.array([*[rank[x] for x in names.to_pylist()], -1], np.int64)
        ok = (trace >= 0) & (src >= 0) & (dst >= 0)
        trace, src, dst, self.inv = trace[ok], to[src[ok]], to[dst[ok]], to[inv[ok]]
        self.edges = trace, src, self.inv, dst
        at = unique_rows(trace, dst, src)
        trace, src, dst = trace[at], src[at], dst[at]
        self.ptrs: list[str] = []
        #: P1: trace, node, ptr. P2: trace, ptr, dep.
        t, node, ptr, of = _pointers(trace, dst, src, self.names, {}, self.ptrs)
        self.p1 = t, node, ptr
        first = np.zeros(len(t), bool)
        first[unique_rows(t, ptr)] = True
        mine = first[of]
        self.p2 = trace[mine], ptr[of[mine]], src[mine]

    def key(self, trace: np.ndarray, code: np.ndarray) -> np.ndarray:
        return trace * max(len(self.names), len(self.ptrs), 1) + code

    def px(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(trace, ptr, reach_ptr), part by part."""
        (t, node, ptr), (t2, ptr2, dep) = self.p1, self.p2
        row, owner = matches(self.key(t2, dep), self.key(t, node))
        trace, src, dst = t2[row], ptr2[row], ptr[owner]
        at = unique_rows(trace, src, dst)
        yield from close_codes(trace[at], src[at], dst[at], max(len(self.ptrs), 1))

    def factored(self) -> tuple[tuple[np.ndarray, ...], tuple[np.ndarray, ...], list[str]]:
        """P2a (trace, ptr, block), P3 (trace, block, dep) and the names of blocks."""
        t, ptr, dep = self.p2
        rank = np.argsort(np.argsort(np.array(self.ptrs, object))) if self.ptrs else np.zeros(0, np.int64)
        order = np.lexsort((rank[ptr], dep, t))
        blocks: list[str] = []
        bt, bdep, block, of = _pointers(t[order], dep[order], ptr[order], self.ptrs, {}, blocks)
        row = block[of]
        at = unique_rows(t[order], ptr[order], row)
        return (t[order][at], ptr[order][at], row[at]), (bt, block, bdep), blocks

    def lineage(self) -> tuple[np.ndarray, ...]:
        """(trace, src, inv, dst): the immediate pairs, with the labels that dst has."""
        (t, node, ptr), (t2, ptr2, dep) = self.p1, self.p2
        row, at = matches(self.key(t, ptr), self.key(t2, ptr2))
        trace, src, dst = t[row], dep[at], node[row]
        et, _, inv, to = self.edges
        once = unique_rows(et, to, inv)
        row, at = matches(self.key(trace, dst), self.key(et[once], to[once]))
        return trace[row], src[row], inv[once][at], dst[row]


def _transitive(table: pa.Table) -> Iterator[pa.Table]:
    """The plain closure of whole traces, by lookups in their stores."""
    traces, (trace,) = coded(table.column("trace_id"))
    names, (src, dst) = coded(table.column("src"), table.column("dst"))
    ok, width = (trace >= 0) & (src >= 0) & (dst >= 0), max(len(names), 1)
    nodes, at = np.unique(np.r_[keyed(trace[ok], src[ok], width), keyed(trace[ok], dst[ok], width)], return_inverse=True)
    of, name = nodes // width, nodes % width
    store = Lookups.of(at[: ok.sum()], at[ok.sum() :], of)
    for s, d in store.transitive():
        yield pa.table({"trace_id": traces.take(pa.array(of[d])), "src": names.take(pa.array(name[s])), "dst": names.take(pa.array(name[d]))})


@dataclass(frozen=True)
class _Given:
    """One of the tables below for whole traces."""

    what: str

    def __call__(self, table: pa.Table) -> Iterator[pa.Table]:
        if self.what == "closure":
            yield from _transitive(table)
            return
        x = InTask(table)
        names, ptrs = pa.array(x.names, pa.string()), pa.array(x.ptrs, pa.string())

        def out(rows, *columns: tuple[str, pa.Array]) -> pa.Table:
            return pa.table({"trace_id": x.traces.take(pa.array(rows[0]))} | {c: of.take(pa.array(v)) for (c, of), v in zip(columns, rows[1:], strict=True)})

        if self.what == "px":
            for part in x.px():
                yield out(part, ("ptr", ptrs), ("reach_ptr", ptrs))
        elif self.what == "lineage":
            yield out(x.lineage(), ("src", names), ("inv_id", names), ("dst", names))
        else:
            p2a, p3, blocks = x.factored()
            of = pa.array(blocks, pa.string())
            yield out(p2a, ("ptr", ptrs), ("block", of)) if self.what == "p2a" else out(p3, ("block", of), ("dep", names))


#: Tables that the store gives of whole traces.
GIVEN = {"px": "trace_id string, ptr string, reach_ptr string", "closure": "trace_id string, src string, dst string", "lineage": "trace_id string, src string, inv_id string, dst string", "p2a": "trace_id string, ptr string, block string", "p3": "trace_id string, block string, dep string"}
#: Rows of lineage whose stores a task makes at a time.
STORE_ROWS = 5_000


def given(lineage: DataFrame, what: str) -> DataFrame:
    """A table of the reduced store of lineage. Stores are made inside tasks, where nothing moves but the lineage; those of giant traces by joins over all of them."""
    if packed_of(lineage) is not None:
        return by_trace(lineage, 0, _Given(what), GIVEN[what])
    sizes = sizes_of(lineage)
    rows = lineage.select("trace_id", "src", "inv_id", "dst")
    if sizes.giant is None:
        return by_trace(rows, sizes.total, _Given(what), GIVEN[what], STORE_ROWS)
    small = by_trace(rows.join(sizes.giant, "trace_id", "left_anti"), sizes.total, _Given(what), GIVEN[what], STORE_ROWS)
    return small.unionByName(_by_joins(rows.join(sizes.giant, "trace_id", "left_semi"), what))


def _by_joins(lineage: DataFrame, what: str) -> DataFrame:
    pairs = lineage.select(*PAIR).distinct()
    if what in ("p2a", "p3"):
        return factor(split(pairs)[1])[what == "p3"]
    store = build(pairs)
    if what == "lineage":
        makers = lineage.select("trace_id", "dst", "inv_id").distinct()
        return to_pairs(store).join(makers, ["trace_id", "dst"]).select("trace_id", "src", "inv_id", "dst")
    return store.px if what == "px" else transitive_pairs(store)
