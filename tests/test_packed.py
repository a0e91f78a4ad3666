"""Whole runs inside tasks, against the operators on tables."""

import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from provtrail import queries
from provtrail.operators import check, nested, unified
from provtrail.schema import TABLES
from provtrail.sources import order_runs
from provtrail.stores import closure, incremental, reduced
from provtrail.stores.bytrace import packed_of

SF = "/root/testdata/sf0.001"


def rows_of(df):
    return Counter(tuple(r[c] for c in sorted(df.columns)) for r in df.collect())


def exchanges(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


@pytest.mark.parametrize("keep", [None, queries.SOME])
def test_lineage_of_packed_runs(spark, keep):
    run = order_runs.order_runs(spark, SF, keep=keep)
    whole = run.with_(lineage=unified.expand(run))
    packed = order_runs.packed_runs(spark, SF, keep=keep)
    assert rows_of(unified.expand_packed(packed)) == rows_of(whole.lineage)
    assert rows_of(unified.compact_packed(packed)) == rows_of(unified.compact(whole)) == rows_of(run.lineage)
    assert check.lineage_sound_packed(packed).isEmpty()


@pytest.mark.parametrize("name", ["lineage_compacted", "lineage_unsound", "lineage_violations", "apply_updates", "apply_updates_serial"])
def test_only_lines_and_orders_move(spark, name):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert exchanges(entry.queries()[name](spark, SF)) == 2
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_violations_of_packed_runs(spark):
    wrong = (("net:1", "settle:1", "total:1"), ("slice:1", "render:2", "gfx:1"))
    got = Counter(r.reason for r in check.lineage_sound_packed(order_runs.packed_runs(spark, SF), wrong).collect())
    n = order_runs.order_runs(spark, SF).structures.where("version_seq = 1").count()
    assert got == {"maker": n, "source": n}


@pytest.mark.parametrize("mode", ["stage", "serial"])
@pytest.mark.parametrize("keep", [None, queries.SOME])
def test_updates_of_packed_runs(spark, mode, keep):
    t = order_runs.order_runs(spark, SF, flow_mode=mode, keep=keep)
    columns = ["trace_id", "node_id", "created_by", "born", "dead"]
    assert rows_of(nested.apply_updates_packed(order_runs.packed_runs(spark, SF, flow_mode=mode, keep=keep))) == rows_of(t.nodes.select(*columns))


@pytest.mark.parametrize("doubling", [False, True])
@pytest.mark.parametrize("n", [5, 70, 300])
def test_closed_codes(n, doubling, monkeypatch):
    monkeypatch.setattr(closure, "BLOCK_BYTES", 4000)  # several blocks of targets
    rng = random.Random(n)
    rows = {(t, rng.randrange(n), rng.randrange(n)) for t in range(4) for _ in range(n)}  # cycles too
    t, s, d = (np.array(c, np.int64) for c in zip(*rows, strict=True))
    true = set()
    for k in range(4):
        out = {a: {y for x, y in ((r[1], r[2]) for r in rows if r[0] == k) if x == a} for a in range(n)}
        for a in range(n):
            seen, todo = set(), list(out[a])
            while todo:
                if (b := todo.pop()) not in seen:
                    seen.add(b)
                    todo += out[b]
            true |= {(k, a, b) for b in seen}
    got = [r for part in closure.close_codes(t, s, d, n, doubling) for r in zip(*(c.tolist() for c in part), strict=True)]
    assert len(got) == len(set(got)) and set(got) == true
    assert closure.count_codes(t, s, d, n, 4, doubling).tolist() == [sum(r[0] == k for r in true) for k in range(4)]


@pytest.mark.parametrize("name", ["closure_order_runs", "closure_doubling"])
def test_closures_of_runs_are_counted_where_they_lie(spark, name):
    made = entry.queries()[name](spark, SF)
    assert packed_of(made) is not None
    assert rows_of(made) == rows_of(closure.closure(unified.expand(order_runs.order_runs(spark, SF))).groupBy("trace_id").count())


@pytest.mark.parametrize("name", ["factored_orders", "factored_p2a_orders", "pointer_closure_orders", "reduced_to_closure_orders", "reduced_to_lineage_orders"])
def test_stores_of_runs_are_made_where_they_lie(spark, name):
    assert packed_of(entry.queries()[name](spark, SF)) is not None


@pytest.mark.parametrize("what", list(reduced.GIVEN))
def test_stores_inside_tasks(spark, what):
    rng = random.Random(2)
    rows = [(t, f"n{a}", f"i{b % 3}", f"n{b}") for t in ("t", "u") for b in range(12) for a in range(b) if rng.random() < 0.3]
    lineage = spark.createDataFrame([*rows, *rows[:5]], TABLES["lineage"])
    made = reduced.given(lineage, what)
    assert "MapInArrow" in made._jdf.queryExecution().toString()
    assert rows_of(made) == rows_of(reduced._by_joins(lineage, what).select(*made.columns))
    assert reduced.given(lineage.limit(0), what).isEmpty()


@pytest.mark.parametrize("most", [3, 1000])
def test_late_pairs_inside_tasks(spark, most, monkeypatch):
    monkeypatch.setattr(incremental, "APPENDED_PAIRS", most)
    rng = random.Random(5)
    rows = [(t, f"n{a}", f"n{b}") for t in ("t", "u") for b in range(12) for a in range(b) if rng.random() < (0.3 if t == "t" else 0.05)]
    pairs = spark.createDataFrame([*rows, ("t", "n9", "n2")], "trace_id string, src string, dst string")
    got = incremental.append_counts(pairs, F.pmod(F.xxhash64("src", "dst"), F.lit(3)) == 0)
    assert rows_of(got) == rows_of(closure.closure(pairs).groupBy("trace_id").count())


def test_hardwired_design_follows_the_lines(spark):
    got = entry.queries()["hardwired_design"](spark, SF)
    k = order_runs.order_runs(spark, SF).nodes.where("type = 'line'").groupBy("trace_id").count().collect()
    true = Counter(x for r in k for x in ((2 * r["count"] + 7, "hardwired", r.trace_id, 3 * r["count"] + 6), (7, "collections", r.trace_id, 6)))
    assert rows_of(got) == true
