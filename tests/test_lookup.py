"""Trails on the reduced store inside tasks, against brute force and the plain store."""

import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

import __spark_entry__ as entry
from provtrail.plans import planner as plans
from provtrail.stores import bits, reduced
from provtrail.stores.bits import Lookups

from .helpers import trace_of

SF = "/root/testdata/sf0.001"


def rows_of(df):
    return Counter(tuple(r[c] for c in sorted(df.columns)) for r in df.collect())


@pytest.mark.parametrize("n", [6, 40, 400])
@pytest.mark.parametrize("cyclic", [False, True])
def test_lookups(n, cyclic):
    rng = random.Random(n)
    pairs = [(t * n + a, t * n + b) for t in range(3) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(2 * n)) if cyclic or a < b]
    below = {}
    for a, b in pairs:
        below.setdefault(a, set()).add(b)
    true = set()
    for a in below:
        seen, todo = set(), list(below[a])
        while todo:
            if (b := todo.pop()) not in seen:
                seen.add(b)
                todo += below.get(b, ())
        true |= {(a, b) for b in seen}
    x = Lookups.of(*(np.array(c, np.int64) for c in zip(*pairs, strict=True)), np.repeat(np.arange(3), n))
    got = [p for s, d in x.transitive() for p in zip(s.tolist(), d.tolist(), strict=True)]
    assert len(got) == len(set(got)) and set(got) == true
    some = {a for a in range(3 * n) if rng.random() < 0.05}
    mask = np.isin(np.arange(3 * n), list(some))
    assert set(np.flatnonzero(x.progeny(mask)).tolist()) == {b for a, b in true if a in some}
    assert set(np.flatnonzero(x.ancestors(mask)).tolist()) == {a for a, b in true if b in some}


def test_no_pairs():
    none = np.zeros(0, np.int64)
    x = Lookups.of(none, none, none)
    assert not len(x.progeny(np.zeros(0, bool))) and not list(x.transitive())


def test_sets_with_equal_sums_stay_apart(monkeypatch):
    monkeypatch.setattr(bits, "_mixed", lambda x: np.zeros(len(x), np.uint64))
    x = Lookups.of(np.array([0, 1, 0]), np.array([2, 3, 4]), np.zeros(5, np.int64))
    assert x.n_ptrs == 2 and x.ptr[0] == x.ptr[2] != x.ptr[1]


@pytest.mark.parametrize("n", [20, 700])
def test_closures_need_no_pointer_rows(n, monkeypatch):
    """The closure of whole traces comes from bits: no pointer gets a name, and no pair of pointers a row."""
    monkeypatch.delattr(reduced, "InTask")
    rows = [(t, f"n{b - k}", f"n{b}") for t in "tu" for b in range(n) for k in (1, 3) if b >= k]
    table = pa.table(dict(zip(("trace_id", "src", "dst"), (list(c) for c in zip(*rows, strict=True)), strict=True)))
    got = [tuple(r.values()) for part in reduced._Given("closure")(table) for r in part.to_pylist()]
    true = {(t, f"n{a}", f"n{b}") for t in "tu" for b in range(n) for a in range(b)}
    assert len(got) == len(true) and set(got) == true


def moves_only_lines(spark, name):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        df = entry.queries()[name](spark, SF)
        assert df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 2
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    got = rows_of(df)
    assert got and got == rows_of(entry.queries()[name.removesuffix("_reduced")](spark, SF))


def test_w11_is_looked_up_where_runs_lie(spark):
    moves_only_lines(spark, "w11_reduced")


def test_small_traces_get_their_store_inside_tasks(spark, monkeypatch):
    """Traces over the bound go by joins, the others by lookups; repeated edges count once."""
    monkeypatch.setattr(plans, "GROUPED_PAIRS", 8)
    rng = random.Random(3)
    edges = [(f"n{a}", f"i:{b % 3 + 1}", f"n{b}") for b in range(9) for a in range(b) if rng.random() < 0.4]
    t = trace_of(spark, edges)
    few = t.lineage.limit(5).selectExpr("'few' AS trace_id", "src", "inv_id", "dst")
    lineage = t.lineage.unionByName(few).unionByName(few)
    t = t.with_(invocations=t.invocations.unionByName(t.invocations.selectExpr("'few' AS trace_id", "inv_id", "actor", "ordinal", "stage", "params")))
    small, walked = (plans.Planner(t, make(lineage)) for make in (plans.reduced_store, plans.plain_store))
    assert small.store.sizes.giant.count() == 1
    for text in ("* ->> n8", "n0 ->> *", "n1 ->> [i:2] ->> *", "[i:1|i:2] -> [i:3]", "n0 -> n1"):
        assert rows_of(small.run(text)) == rows_of(walked.run(text)), text
        assert rows_of(small.exists(text)) == rows_of(walked.exists(text)), text


@pytest.mark.parametrize("name", ["q5_reduced_all_3000", "q2_reduced_all_3000"])
def test_layered_traces_read_events_only(spark, name):
    df = entry.queries()[name](spark, SF)
    plan = df._jdf.queryExecution().toString()
    assert "MapInArrow" in plan and "provtrail-" not in plan  # no table of lineage or pointers is written
    got = rows_of(df)
    assert got and got == rows_of(entry.queries()[name.replace("reduced", "plain")](spark, SF))


def test_invocations_of_result_is_looked_up_where_runs_lie(spark):
    moves_only_lines(spark, "invocations_of_result_reduced")


def test_w07_is_looked_up_where_runs_lie(spark):
    moves_only_lines(spark, "w07_reduced")


def test_step_is_looked_up_where_runs_lie(spark):
    moves_only_lines(spark, "step_reduced")


def test_step_via_is_looked_up_where_runs_lie(spark):
    moves_only_lines(spark, "step_via_reduced")
