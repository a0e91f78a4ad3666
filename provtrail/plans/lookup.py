"""Trails on the reduced store of whole traces inside a task: its steps forwards and backwards, each a lookup in the store.

The steps are those that ``planner`` takes over all traces with joins. Node sets
and invocations come as rows beside the edges (``edges_on_paths``,
``traces_with_path``), or are read off traces that lie together (``Asked``).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from ..operators.tree import Step, parse_path
from ..stores.bits import Lookups
from ..stores.bytrace import Coded, coded, unique_rows
from .trail import ANY, Automaton, Call, Label, Loop, Match, Nodes, Row, Test, Trail, flat, labels
from .walk import Walk

#: One edge or more.
PLUS = Row((ANY, Loop()))


def grouped(steps: list) -> list:
    """Steps with any edge and a loop after it taken as one."""
    out: list = []
    for s in steps:
        if isinstance(s, Loop) and out and out[-1] == Match(ANY):
            out[-1] = PLUS
        elif not (isinstance(s, Loop) and out and (isinstance(out[-1], Loop) or out[-1] == PLUS)):
            out.append(s)
    return out


def by_steps(t: Trail) -> bool:
    """Whether the trail is made of node sets, loops and single invocations, so that lookups answer it."""
    return all(not isinstance(s, Match) or labels(s.firings) is not None for s in flat(t.steps))


def kept(t: Trail, src: np.ndarray, dst: np.ndarray, trace_of: np.ndarray, passes: list[np.ndarray], taken: dict[Label, np.ndarray]) -> np.ndarray:
    """Which edges lie on a path. Nodes are numbered; passes has the members of the trail's node sets in turn, taken the edges of a label."""
    store, n, tests = Lookups.of(src, dst, trace_of), len(trace_of), iter(passes)

    def mask(nodes: np.ndarray) -> np.ndarray:
        out = np.zeros(n, bool)
        out[nodes] = True
        return out

    at, done = None, []
    for s in grouped(flat(t.steps)):
        start, after, hit = at, None, None
        if isinstance(s, Test):
            members = next(tests)
            at = members if at is None else at & members
        elif isinstance(s, Loop) or s == PLUS:
            further = None if at is None else store.progeny(at)
            after = None if at is None else at | further
            at = after if isinstance(s, Loop) else mask(dst) if at is None else further
        else:
            hit = np.ones(len(src), bool) if ANY in labels(s.firings) else np.any([taken[x] for x in labels(s.firings)], axis=0)
            hit = hit if at is None else hit & at[src]
            at = mask(dst[hit])
        done.append((s, start, after, hit))
    found, end = np.zeros(len(src), bool), at
    for s, start, after, hit in reversed(done):
        if isinstance(s, Loop) or s == PLUS:
            further = None if end is None else store.ancestors(end)
            before = None if end is None else end | further
            found |= (True if after is None else after[src]) & (np.ones(len(src), bool) if before is None else before[dst])
            if s == PLUS:
                before = mask(src) if end is None else further
            end = start if before is None else before if start is None else before & start
        elif not isinstance(s, Test):
            hit = hit if end is None else hit & end[dst]
            found |= hit
            end = mask(src[hit])
    return found


# --- node sets and invocations as rows ------------------------------------------------------------


def _found(table: pa.Table, t: Trail, machine: Automaton, fixed: dict[int, str]) -> tuple[Walk, np.ndarray]:
    walk = Walk(machine, fixed)
    walk.load(table)
    passes = [walk.passes[k] for k in range(len(machine.tests))]
    return walk, kept(t, walk.src, walk.dst, walk.trace_of, passes, walk.taken)


def edges_on_paths(table: pa.Table, machine: Automaton, fixed: dict[int, str], steps: Trail) -> Iterator[pa.Table]:
    walk, hit = _found(table, steps, machine, fixed)
    rows = walk.table.take(pa.array(walk.rows[hit])).select(["trace_id", "src", "inv_id", "dst"])
    _, (inv,) = coded(rows.column("inv_id"))
    yield rows.take(pa.array(unique_rows(walk.src[hit], inv, walk.dst[hit])))


def traces_with_path(table: pa.Table, machine: Automaton, fixed: dict[int, str], steps: Trail) -> Iterator[pa.Table]:
    walk, hit = _found(table, steps, machine, fixed)
    yield pa.table({"trace_id": walk.traces.take(pa.array(np.unique(walk.trace_of[walk.src[hit]])))})


# --- traces that lie together ----------------------------------------------------------------------


def _path(n) -> list[Step] | None:
    """The steps of a path without attributes, each to descendants."""
    if not isinstance(n, Nodes) or n.quoted or not n.text.startswith("/"):
        return None
    steps = parse_path(n.text)
    return steps if all(s.deep and not s.attribute and not s.tests for s in steps) else None


def packed(e) -> bool:
    """Whether an expression is a trail, or the invocations of one, that can be read off traces that lie together."""
    if isinstance(e, Call):
        return e.name == "invocations" and packed(e.of)
    if not isinstance(e, Trail) or not by_steps(e):
        return False
    sets = [s.nodes for s in e.steps if isinstance(s, Test)]
    named = [x for s in flat(e.steps) if isinstance(s, Match) for x in labels(s.firings)]
    return all(isinstance(n, Nodes) and (n.quoted or not n.text.startswith("/") or _path(n) is not None) for n in sets) and not any(x.params for x in named)


@dataclass(frozen=True)
class Asked:
    """Edges of a trail, or their invocations, on the reduced store of some whole traces."""

    trail: Trail
    invocations: bool

    def __call__(self, x: Coded) -> Iterator[pa.Table]:
        nodes, at = np.unique(np.r_[x.key(x.trace, x.src), x.key(x.trace, x.dst)], return_inverse=True)
        passes = [self._members(x, s.nodes, nodes) for s in self.trail.steps if isinstance(s, Test)]
        named = {label for s in flat(self.trail.steps) if isinstance(s, Match) for label in labels(s.firings)}
        taken = {label: self._taken(x, label) for label in named if label != ANY}
        hit = kept(self.trail, at[: len(x.src)], at[len(x.src) :], nodes // x.width, passes, taken)
        trace, src, inv, dst = x.trace[hit], x.src[hit], x.inv[hit], x.dst[hit]
        if self.invocations:
            once = unique_rows(trace, inv)
            yield x.named(trace[once], inv_id=inv[once])
        else:
            yield x.named(trace, src=src, inv_id=inv, dst=dst)

    def _members(self, x: Coded, n: Nodes, nodes: np.ndarray) -> np.ndarray:
        if n.any:
            return np.ones(len(nodes), bool)
        if n.text in x.sets:
            return np.isin(nodes, x.sets[n.text])
        steps = _path(n)
        if steps is None:
            try:
                return nodes % x.width == x.code(n.text)
            except KeyError:
                return np.zeros(len(nodes), bool)
        found = None
        for s in steps:
            rows = np.ones(len(x.node), bool) if s.name == "*" else x.of_kind(x.node, s.name)
            if found is not None:
                below = np.isin(x.key(x.node_trace[x.below], x.above), x.node_key()[found])
                rows[np.bincount(x.below[below], minlength=len(rows)) == 0] = False
            found = rows
        return np.isin(nodes, x.node_key()[found])

    def _taken(self, x: Coded, label: Label) -> np.ndarray:
        name, _, ordinal = label.actor.lower().partition(":")
        firing = x.firing[x.of_kind(x.firing % x.width, name, int(ordinal) if ordinal else None)]
        return np.isin(x.key(x.trace, x.inv), firing)
