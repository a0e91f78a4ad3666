"""Trails on whole traces inside a task: one walk forwards and one backwards over (node, state of the automaton)."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from ..stores.bytrace import coded, keyed
from .trail import Automaton

#: Columns of the rows that a walk takes: kind 0 edges; 1 + k members (in src) of test k; -1 - k invocations of label k.
ROWS = "trace_id string, kind int, src string, inv_id string, dst string"
EDGES = "trace_id string, src string, inv_id string, dst string"


class _Out:
    """Edges by their source: the targets of many nodes at once."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, n: int):
        order = np.argsort(src, kind="stable")
        self.dst = dst[order]
        self.start = np.searchsorted(src[order], np.arange(n + 1))

    def of(self, nodes: np.ndarray) -> np.ndarray:
        sizes = self.start[nodes + 1] - self.start[nodes]
        ends = np.cumsum(sizes)
        at = np.repeat(self.start[nodes] - (ends - sizes), sizes) + np.arange(ends[-1] if len(ends) else 0)
        return self.dst[at]


@dataclass
class Walk:
    """An automaton on the edges of some traces; ``fixed`` has the node id of tests that are just that."""

    machine: Automaton
    fixed: dict[int, str]

    def load(self, table: pa.Table) -> None:
        kind = np.asarray(table.column("kind").combine_chunks())
        self.traces, (trace,) = coded(table.column("trace_id"))
        names, (src, dst) = coded(table.column("src"), table.column("dst"))
        _, (inv,) = coded(table.column("inv_id"))
        edge = np.flatnonzero(kind == 0)
        self.table, self.rows = table, edge
        width, most = max(len(names), 1), int(inv.max(initial=0)) + 1
        tests = {k: keyed(trace[kind == 1 + k], src[kind == 1 + k], width) for k in range(len(self.machine.tests)) if k not in self.fixed}
        nodes = np.unique(np.concatenate([keyed(trace[edge], src[edge], width), keyed(trace[edge], dst[edge], width)]))
        self.n, self.trace_of = len(nodes), nodes // width
        self.src, self.dst = (np.searchsorted(nodes, keyed(trace[edge], x[edge], width)) for x in (src, dst))
        self.passes = {k: np.isin(nodes, members) for k, members in tests.items()}
        for k, name in self.fixed.items():
            at = names.index(pa.scalar(name, pa.string())).as_py()
            self.passes[k] = nodes % width == at if at >= 0 else np.zeros(self.n, bool)
        firing = keyed(trace, inv, most)
        self.taken = {x: np.isin(firing[edge], firing[kind == -1 - k]) for k, x in enumerate(self.machine.labels)}
        self.taken[None] = np.ones(len(edge), bool)

    def passing(self, tests: frozenset) -> np.ndarray:
        ok = np.ones(self.n, bool)
        for k in tests:
            ok &= self.passes[k]
        return ok

    def ended(self, state: int) -> np.ndarray:
        """Nodes where a path may end in a state."""
        ok = np.zeros(self.n, bool)
        for tests in self.machine.ends.get(state, ()):
            ok |= self.passing(tests)
        return ok

    def forward(self, until_hit: bool = False) -> tuple[dict[int, np.ndarray], np.ndarray]:
        """(nodes seen in each state, traces with a path's end); with ``until_hit`` a trace is left at its first end."""
        states = {0} | {m.target for m in self.machine.moves}
        seen = {q: np.zeros(self.n, bool) for q in states}
        end = {q: self.ended(q) for q in states}
        ok = {m: self.passing(m.tests) for m in self.machine.moves}
        out = {label: _Out(self.src[taken], self.dst[taken], self.n) for label, taken in self.taken.items()}
        hit = np.zeros(len(self.traces), bool)
        seen[0][:] = True
        new = {0: np.arange(self.n)}
        while new:
            found: dict[int, list[np.ndarray]] = {}
            for m in self.machine.moves:
                if m.source in new:
                    at = new[m.source]
                    found.setdefault(m.target, []).append(out[m.label].of(at[ok[m][at]]))
            new = {}
            for q, parts in found.items():
                nodes = np.unique(np.concatenate(parts))
                nodes = nodes[~seen[q][nodes]]
                seen[q][nodes] = True
                hit[self.trace_of[nodes[end[q][nodes]]]] = True
                if len(nodes):
                    new[q] = nodes
            if until_hit:
                new = {q: left for q, nodes in new.items() if len(left := nodes[~hit[self.trace_of[nodes]]])}
        return seen, hit

    def kept(self) -> np.ndarray:
        """Which edges lie on a path."""
        seen, _ = self.forward()
        use = [(m, np.flatnonzero(self.taken[m.label] & (seen[m.source] & self.passing(m.tests))[self.src])) for m in self.machine.moves]
        into = {m: _Out(self.dst[at], self.src[at], self.n) for m, at in use}
        good = {q: np.zeros(self.n, bool) for q in seen}
        new = {q: np.flatnonzero(seen[q] & self.ended(q)) for q in seen}
        if 0 not in {m.target for m in self.machine.moves}:
            new.pop(0)
        for q, nodes in new.items():
            good[q][nodes] = True
        while new:
            found: dict[int, list[np.ndarray]] = {}
            for m, _ in use:
                if m.target in new:
                    found.setdefault(m.source, []).append(into[m].of(new[m.target]))
            new = {}
            for q, parts in found.items():
                nodes = np.unique(np.concatenate(parts))
                nodes = nodes[~good[q][nodes]]
                good[q][nodes] = True
                if len(nodes):
                    new[q] = nodes
        keep = np.zeros(len(self.rows), bool)
        for m, at in use:
            keep[at[good[m.target][self.dst[at]]]] = True
        return keep


def edges_on_paths(table: pa.Table, machine: Automaton, fixed: dict[int, str]) -> Iterator[pa.Table]:
    walk = Walk(machine, fixed)
    walk.load(table)
    yield walk.table.take(pa.array(walk.rows[walk.kept()])).select(["trace_id", "src", "inv_id", "dst"])


def traces_with_path(table: pa.Table, machine: Automaton, fixed: dict[int, str]) -> Iterator[pa.Table]:
    walk = Walk(machine, fixed)
    walk.load(table)
    yield pa.table({"trace_id": walk.traces.take(pa.array(np.flatnonzero(walk.forward(True)[1])))})
