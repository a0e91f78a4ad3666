import random

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st

from provtrail.stores import closure, incremental, plain, reduced

from .helpers import pair_set


def pairs(spark, rows, trace="t"):
    return spark.createDataFrame([(trace, a, b) for a, b in rows], "trace_id string, src string, dst string")


def brute(rows):
    done = set(rows)
    while True:
        more = done | {(a, d) for a, b in done for c, d in done if b == c}
        if more == done:
            return done
        done = more


def dag(seed, n=10, p=0.3):
    rng = random.Random(seed)
    return [(f"n{a}", f"n{b}") for b in range(n) for a in range(b) if rng.random() < p]


@pytest.mark.parametrize("strategy", closure.STRATEGIES)
def test_closure_strategies(spark, strategy):
    rows = dag(3)
    both = pairs(spark, rows).unionByName(pairs(spark, rows[:5], "u"))
    got = closure.closure(both, strategy)
    assert pair_set(got.where("trace_id = 't'")) == brute(rows)
    assert pair_set(got.where("trace_id = 'u'")) == brute(rows[:5])


@pytest.mark.parametrize("strategy", ["grouped", "doubling", "seminaive"])
def test_closure_of_a_cycle_ends(spark, strategy):
    rows = [("a", "b"), ("b", "c"), ("c", "a"), ("z", "a")]
    assert pair_set(closure.closure(pairs(spark, rows), strategy)) == brute(rows)


def test_closure_routes_large_traces(spark):
    rows = dag(5)
    both = pairs(spark, rows).unionByName(pairs(spark, rows[:3], "small"))
    got = closure.closure(both, "auto", grouped_pairs=5)
    assert pair_set(got.where("trace_id = 't'")) == brute(rows)
    assert pair_set(got.where("trace_id = 'small'")) == brute(rows[:3])
    assert closure.closure(pairs(spark, [])).isEmpty()


@given(st.sets(st.tuples(st.integers(0, 12), st.integers(0, 12)), max_size=40))
@settings(max_examples=60, deadline=None)
def test_closed_arrays(rows):
    import numpy as np

    src, dst = (np.array([r[k] for r in rows], np.int64) for k in (0, 1))
    s, d = closure.close_arrays(src, dst, 13)
    assert set(zip(s.tolist(), d.tolist(), strict=True)) == brute(rows)


def test_shared_dependencies_take_six_rows(spark):
    rows = [(d, n) for n in ("n4", "n5", "n6") for d in ("n1", "n2", "n3")]
    p = pairs(spark, rows)
    p1, p2 = reduced.split(p)
    assert (p.count(), p1.count(), p2.count()) == (9, 3, 3)
    assert reduced.collisions(p).isEmpty()


@given(seed=st.integers(0, 1000))
@settings(max_examples=5, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
def test_reduced_equals_plain(spark, seed):
    rows = dag(seed, 9, 0.4)
    p = pairs(spark, rows)
    store = reduced.build(p)
    assert pair_set(reduced.transitive_pairs(store)) == brute(rows)
    assert pair_set(reduced.to_pairs(store)) == set(rows)
    p2a, p3 = reduced.factor(store.p2)
    again = p2a.join(p3, ["trace_id", "block"]).selectExpr("trace_id", "ptr", "dep")
    assert again.exceptAll(store.p2).isEmpty() and store.p2.exceptAll(again).isEmpty()


def test_late_edges_any_order(spark):
    rows = dag(8, 9, 0.4)
    random.Random(1).shuffle(rows)
    closed = pairs(spark, [])
    for k in range(0, len(rows), 4):
        closed = incremental.append(closed, pairs(spark, rows[k : k + 4]))
    assert pair_set(closed) == brute(rows)


def test_reduced_store_takes_new_pairs(spark):
    rows = dag(4, 8, 0.4)
    old = pairs(spark, rows[:-3]).unionByName(pairs(spark, [("a", "b")], "u"))
    store = incremental.append_edges(reduced.build(old), old, pairs(spark, rows[-3:]))
    got = reduced.transitive_pairs(store)
    assert pair_set(got.where("trace_id = 't'")) == brute(rows)
    assert pair_set(got.where("trace_id = 'u'")) == {("a", "b")}


@pytest.mark.parametrize("strategy", ["auto", "grouped", "frontier"])
def test_reach(spark, strategy):
    rows = dag(6)
    starts = spark.createDataFrame([("t", "n2"), ("other", "x")], "trace_id string, node string")
    got = {(r.trace_id, r.node) for r in plain.reach(pairs(spark, rows), starts, strategy).collect()}
    assert got == {("t", "n2"), ("other", "x")} | {("t", b) for a, b in brute(rows) if a == "n2"}


def test_written_store_reads_back(spark, tmp_path):
    store = reduced.build(pairs(spark, dag(2)))
    reduced.write(store, str(tmp_path / "s"))
    assert pair_set(reduced.to_pairs(reduced.read(spark, str(tmp_path / "s")))) == set(dag(2))
