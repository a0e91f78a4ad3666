"""The reduced store of some whole traces as numbers, and its pointers' closure as bits: lookups without iteration.

Nodes are numbered over all traces, so a number says its trace too.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

from .bytrace import OUT_ROWS, matches
from .bytrace import mixed as _mixed
from .closure import SMALL_WORDS, _bits, _Local, _parts, reach_block


def _same_sets(member: np.ndarray, begins: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number of each set among the different ones, first of each of these); sets are sorted runs of ``member`` between ``begins``."""
    sizes = np.diff(begins)
    sums = np.add.reduceat(_mixed(member), begins[:-1])
    _, first, at = np.unique(sums, return_index=True, return_inverse=True)
    like = first[at]
    equal = sizes == sizes[like]
    if equal.all():
        equal = member == member[np.repeat(begins[:-1][like] - begins[:-1], sizes) + np.arange(len(member))]
    if not equal.all():  # sums collide
        known: dict[bytes, int] = {}
        at = np.array([known.setdefault(member[i:j].tobytes(), len(known)) for i, j in zip(begins[:-1].tolist(), begins[1:].tolist(), strict=True)], np.int64)
        first = np.unique(at, return_index=True)[1]
    return at, first


@dataclass
class Lookups:
    """P1 (node, ptr), P2 (ptr, dep) and PX as bits, of pairs of numbered nodes."""

    node: np.ndarray
    ptr: np.ndarray
    holder: np.ndarray
    dep: np.ndarray
    n: int
    n_ptrs: int

    @classmethod
    def of(cls, src: np.ndarray, dst: np.ndarray, trace_of: np.ndarray) -> Lookups:
        """The store; ``trace_of`` has each node's trace."""
        n = len(trace_of)
        pairs = np.unique(dst * n + src)
        owner, member = (pairs // max(n, 1), pairs % max(n, 1)) if n else (pairs, pairs)
        begins = np.r_[np.flatnonzero(np.diff(owner, prepend=-1)), len(owner)]
        if not len(owner):
            none = np.zeros(0, np.int64)
            out = cls(none, none, none, none, n, 0)
            out._groups = []
            return out
        ptr, first = _same_sets(member, begins)
        node, sizes = owner[begins[:-1]], np.diff(begins)
        at = np.repeat(begins[first] - (np.cumsum(sizes[first]) - sizes[first]), sizes[first]) + np.arange(sizes[first].sum())
        out = cls(node, ptr, np.repeat(np.arange(len(first)), sizes[first]), member[at], n, len(first))
        out._close(trace_of[member[begins[first]]])
        return out

    def _close(self, trace: np.ndarray) -> None:
        """PX; trace is each pointer's."""
        of_node = np.full(self.n, -1)
        of_node[self.node] = self.ptr
        on = of_node[self.dep] >= 0
        pairs = np.unique(self.holder[on] * self.n_ptrs + of_node[self.dep[on]])
        src, dst = pairs // self.n_ptrs, pairs % self.n_ptrs
        #: Pointers whose rows of bits lie together: (pointers with a row, their bits, traces as numbers of these rows, pointers that bits stand for, their traces, their places).
        self._groups = []
        if not len(src):
            return
        x = _Local.of(trace[src], src, dst, self.n_ptrs)
        name, local = x.nodes % self.n_ptrs, np.arange(len(x.nodes)) - x.begin
        words = (x.size + 63) // 64
        small, large = _parts(x)
        for w in small:
            at, reach = _bits(x, w, False)
            mine = np.flatnonzero(words == w)
            found, of = np.unique(x.begin[mine], return_inverse=True)
            self._groups.append((name[at], reach, np.searchsorted(found, x.begin[at]), name[mine], of, local[mine]))
        for s, d, n, begin in large:
            width = -(-n // 64)
            reach = np.zeros((n, width * 8), np.uint8)
            bits = reach_block(s, d, n, 0, n)
            for k in range(0, n, 1024):  # bits begin at the other end there
                reach[k : k + 1024, : bits.shape[1]] = np.packbits(np.unpackbits(bits[k : k + 1024], axis=1), axis=1, bitorder="little")
            here = name[begin : begin + n]
            none = np.zeros(n, np.int64)
            self._groups.append((here, reach.view(np.uint64), none, here, none, np.arange(n)))

    def _reached_by(self, ptrs: np.ndarray) -> np.ndarray:
        """The pointers (as a mask) and all that they reach."""
        out = ptrs.copy()
        for row, reach, row_trace, name, trace, place in self._groups:
            use = np.flatnonzero(ptrs[row])
            if len(use):
                use = use[np.argsort(row_trace[use], kind="stable")]
                begins = np.flatnonzero(np.diff(row_trace[use], prepend=-1))
                all_ = np.zeros((int(trace.max()) + 1, reach.shape[1]), np.uint64)
                all_[row_trace[use[begins]]] = np.bitwise_or.reduceat(reach[use], begins, axis=0)
                out[name[(all_[trace, place >> 6] >> (place & 63).astype(np.uint64)) & np.uint64(1) > 0]] = True
        return out

    def _that_reach(self, ptrs: np.ndarray) -> np.ndarray:
        """The pointers and all that reach them."""
        out = ptrs.copy()
        for row, reach, row_trace, name, trace, place in self._groups:
            on = np.flatnonzero(ptrs[name])
            if len(on):
                wanted = np.zeros((int(trace.max()) + 1, reach.shape[1]), np.uint64)
                np.bitwise_or.at(wanted, (trace[on], place[on] >> 6), np.uint64(1) << (place[on] & 63).astype(np.uint64))
                out[row[(reach & wanted[row_trace]).any(axis=1)]] = True
        return out

    def ancestors(self, nodes: np.ndarray) -> np.ndarray:
        """What the nodes (as a mask) depend on, over any number of steps."""
        own, out = np.zeros(self.n_ptrs, bool), np.zeros(self.n, bool)
        own[self.ptr[nodes[self.node]]] = True
        out[self.dep[self._reached_by(own)[self.holder]]] = True
        return out

    def progeny(self, nodes: np.ndarray) -> np.ndarray:
        """What depends on the nodes, over any number of steps."""
        holding, out = np.zeros(self.n_ptrs, bool), np.zeros(self.n, bool)
        holding[self.holder[nodes[self.dep]]] = True
        out[self.node[self._that_reach(holding)[self.ptr]]] = True
        return out

    def transitive(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The plain closure (src, dst) that the store stands for, part by part: members of the own set and of all sets that it reaches."""
        order = np.argsort(self.ptr, kind="stable")
        owners, owned = self.node[order], np.searchsorted(self.ptr[order], np.arange(self.n_ptrs + 1))

        def pairs(ptr: np.ndarray, reached: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            row, at = matches(reached, self.holder)
            once = np.unique(ptr[row] * self.n + self.dep[at])
            ptr, dep = once // self.n, once % self.n
            sizes = owned[ptr + 1] - owned[ptr]
            at = np.repeat(owned[ptr] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
            return np.repeat(dep, sizes), owners[at]

        alone = np.ones(self.n_ptrs, bool)
        for row, reach, row_trace, name, _, place in self._groups:
            alone[row] = False
            first, words = np.flatnonzero(place == 0), reach.shape[1]
            if words > SMALL_WORDS:
                yield from self._sets(name, reach, owners, owned)
                continue
            step = max(1, OUT_ROWS // (8 * words))
            for k in range(0, len(row), step):
                one, bit = np.nonzero(np.unpackbits(reach[k : k + step].view(np.uint8), axis=1, bitorder="little"))
                here = row[k : k + step]
                yield pairs(np.r_[here[one], here], np.r_[name[first[row_trace[k + one]] + bit], here])
        rest = np.flatnonzero(alone)
        for k in range(0, len(rest), OUT_ROWS):
            yield pairs(rest[k : k + OUT_ROWS], rest[k : k + OUT_ROWS])

    def _sets(self, name: np.ndarray, reach: np.ndarray, owners: np.ndarray, owned: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The same for the pointers of one trace, whose sets are bits too."""
        place = np.full(self.n_ptrs, -1)
        place[name] = np.arange(len(name))
        mine = place[self.holder] >= 0
        deps, at = np.unique(self.dep[mine], return_inverse=True)
        held = np.zeros((len(name), -(-len(deps) // 8)), np.uint8)
        np.bitwise_or.at(held, (place[self.holder[mine]], at >> 3), np.uint8(1) << (at & 7).astype(np.uint8))
        src, dst, n = [], [], 0
        for k, ptr in enumerate(name.tolist()):
            row = reach[k]
            further = np.flatnonzero(np.unpackbits(row.view(np.uint8), bitorder="little")) if row.any() else row[:0].astype(np.int64)
            whole = held[k] | np.bitwise_or.reduce(held[further], axis=0) if len(further) else held[k]
            found = deps[np.flatnonzero(np.unpackbits(whole, bitorder="little"))]
            for node in owners[owned[ptr] : owned[ptr + 1]].tolist():
                src.append(found)
                dst.append(np.full(len(found), node))
                n += len(found)
            if n >= OUT_ROWS:
                yield np.concatenate(src), np.concatenate(dst)
                src, dst, n = [], [], 0
        if n:
            yield np.concatenate(src), np.concatenate(dst)
