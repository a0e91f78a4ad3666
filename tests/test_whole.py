"""Registered queries on whole tables, against their SQL."""

from collections import Counter

import duckdb
import pytest

import __spark_entry__ as entry
from provtrail.sources import layered

ROWS = 1130  # several traces of 100 and 500 and a shorter last one


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    at = str(tmp_path_factory.mktemp("events"))
    spark.range(ROWS).withColumnRenamed("id", "event_id").repartition(3).write.parquet(f"{at}/events.parquet")
    return at


def rows_of(df):
    return Counter(tuple(r[c] for c in sorted(df.columns)) for r in df.collect())


def sql_rows(folder, sql):
    with duckdb.connect() as db:
        db.execute(f"CREATE VIEW events AS SELECT * FROM '{folder}/events.parquet/*.parquet'")
        got = db.execute(sql)
        names = [d[0] for d in got.description]
        order = sorted(range(len(names)), key=names.__getitem__)
        return Counter(tuple(r[k] for k in order) for r in got.fetchall())


BASIC = [f"{q}_{s}_all_500" for q in ("q1", "q2", "q3", "q4", "q5") for s in ("plain", "reduced")]
STORED = ["trace_stats", "pointer_p1", "pointer_p2", "factored", "pointer_closure", "storage_rows", "reduced_to_closure", "reduced_to_lineage"]


@pytest.mark.parametrize("name", [*BASIC, *[f"{s}_all_100" for s in STORED]])
def test_whole_events(spark, folder, name):
    got = rows_of(entry.queries()[name](spark, folder))
    assert got and got == sql_rows(folder, entry.oracle_sql()[name])


def test_every_event_and_size_counts(spark, folder):
    known = entry.queries()
    for n in layered.SIZES:
        traces = {r.trace_id for r in layered.whole(spark, folder, n).select("trace_id").distinct().collect()}
        assert traces == {f"layered-{n}-{k}" for k in range(-(-ROWS // n))}
        assert all(f"{q}_{s}_all_{n}" in known for q in ("q1", "q2", "q3", "q4", "q5") for s in ("plain", "reduced"))
    assert all(f"{s}_orders" in known for s in STORED)
