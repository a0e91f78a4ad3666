"""Traces with equal rows are worked on once, and the result stands for each of them."""

import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

import __spark_entry__ as entry
from provtrail.stores import bytrace
from provtrail.stores.bytrace import Alike

SF = "/root/testdata/sf0.001"


class Doubled:
    """Each row twice, the second with its place among all rows of its trace; counts the rows that it got."""

    def __init__(self):
        self.rows, self.most = 0, 0

    def __call__(self, table):
        self.rows, self.most = self.rows + len(table), max(self.most, len(table))
        a, b = (table.column(c).to_pylist() for c in "ab")
        yield pa.table({"trace_id": table.column("trace_id"), "x": pa.array([f"{i}:{j}" for i, j in zip(a, b, strict=True)])})
        yield pa.table({"trace_id": table.column("trace_id"), "x": pa.array([f"again {i}" for i in a])})


def some_traces(n):
    rng = random.Random(n)
    kinds = [[(rng.randrange(3), rng.randrange(3)) for _ in range(rng.randint(1, 4))] for _ in range(6)] + [[(1, 2), (2, 1)], [(2, 1), (1, 2)], [(1, 2)]]
    return [(f"t{k}", i, j) for k in range(n) for i, j in rng.choice(kinds)]


def table_of(rows):
    return pa.table(dict(zip(("trace_id", "a", "b"), map(list, zip(*rows, strict=True)), strict=True)))


@pytest.mark.parametrize("collide", [False, True])
@pytest.mark.parametrize("chunk", [1, 7, 1000])
def test_each_trace_gets_its_rows(collide, chunk, monkeypatch):
    if collide:
        monkeypatch.setattr(bytrace, "mixed", lambda x: np.zeros(len(x), np.uint64))
    monkeypatch.setattr(bytrace, "OUT_ROWS", 50)
    rows, step = some_traces(200), Doubled()
    got = Counter(tuple(r.values()) for out in Alike((step,), chunk)(table_of(rows)) for r in out.to_pylist())
    assert got == Counter((r["trace_id"], r["x"]) for out in Doubled()(table_of(rows)) for r in out.to_pylist())
    assert step.most <= max(chunk, 4) + 4
    if not collide:
        assert step.rows <= 9 * 4 < len(rows)


def test_runs_alike_are_answered_once(spark):
    """w07: a chunk's runs of the same number of lines are one, and only the lines' numbers move."""
    df = entry.queries()["w07_reduced"](spark, SF)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("l_extendedprice") == 1 < plan.count("l_linenumber")  # once where the table stands
    (step,) = bytrace.packed_of(df).steps
    assert isinstance(step, Alike)


@pytest.mark.parametrize("name", ["invocations_of_result_reduced", "step_reduced", "step_via_reduced"])
def test_others_too(spark, name):
    df = entry.queries()[name](spark, SF)
    assert [type(s) for s in bytrace.packed_of(df).steps] == [Alike]
    assert df._jdf.queryExecution().optimizedPlan().toString().count("l_extendedprice") == 1


@pytest.mark.parametrize("n", [100, 3000])
def test_layered_traces_move_ranks_only(spark, n):
    df = entry.queries()[f"q2_reduced_all_{n}"](spark, SF)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "Generate" not in plan and plan.count("Join") == 0 and plan.count("Repartition") == 1
    rows = lambda x: Counter(tuple(r[c] for c in ("trace_id", "src", "inv_id", "dst")) for r in x.collect())
    assert rows(df) == rows(entry.queries()[f"q2_plain_all_{n}"](spark, SF))
