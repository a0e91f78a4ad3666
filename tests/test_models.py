import random
import pytest
from pyspark.sql import functions as F

from provtrail.queries import QUERIES, run_texts, texts
from provtrail.operators import baseline, basic, check, firing, measure, nested, tree, unified, versions
from provtrail.sources import io, layered, order_runs, pages
from provtrail.sources.events import event_stream

from .helpers import edge_set, lineage, node_set, trace_of

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def flow(spark):
    return trace_of(spark, [], flow_in=[("s1", "a"), ("s2", "b"), ("s3", "c"), ("s3", "d"), ("s4", "d")], flow_out=[("a", "s2"), ("a", "s3"), ("b", "s4"), ("d", "s5")])


@pytest.fixture(scope="module")
def run(spark):
    """One run with two lines."""
    t = order_runs.order_runs(spark, SF)
    k = t.nodes.where("type = 'line'").groupBy("trace_id").count().where("count = 2").orderBy("trace_id").limit(1)
    return t.only(k)


def test_dependency_views(flow):
    assert {(r.dst, r.src) for r in basic.data_deps(flow.flow_in, flow.flow_out).collect()} == {("s2", "s1"), ("s3", "s1"), ("s4", "s2"), ("s5", "s3"), ("s5", "s4")}
    assert {(r.later, r.earlier) for r in basic.invocation_deps(flow.flow_in, flow.flow_out).collect()} == {("b", "a"), ("c", "a"), ("d", "a"), ("d", "b")}
    assert check.single_writer(flow.flow_out).isEmpty()


def test_interchange_is_lossless(flow):
    back = basic.from_standard(basic.to_standard(flow.flow_in, flow.flow_out))
    for got, want in zip(back, (flow.flow_in, flow.flow_out), strict=True):
        assert got.select(want.columns).exceptAll(want).isEmpty() and want.exceptAll(got.select(want.columns)).isEmpty()


def test_cycle_is_found(spark):
    assert check.acyclic(lineage(spark, [("a", "i", "b"), ("b", "i", "c")])).isEmpty()
    left = check.acyclic(lineage(spark, [("a", "i", "b"), ("b", "i", "a"), ("z", "i", "a")]))
    assert {(r.src, r.dst) for r in left.collect()} == {("a", "b"), ("b", "a")}


def test_stateful_firing_sees_earlier_input(spark):
    rows = spark.createDataFrame([(1, 1, "a"), (1, 2, "a")], "k int, n int, actor string")
    none = edge_set(firing.firings(rows, "k", "n", "actor", "n", 0))
    every = edge_set(firing.firings(rows, "k", "n", "actor", "n", None))
    assert every - none == {("in:1", "a:2", "out:2")} and len(none) == 2


def test_run_versions(run):
    assert run.nodes.count() == 20 and run.lineage.count() == 19 and unified.expand(run).count() == 23
    assert {r.struct_id for r in versions.run_inputs(run).collect()} == {"s1"}
    assert {r.struct_id for r in versions.run_outputs(run).collect()} == {"s6"}
    sizes = [r["n_nodes"] for r in baseline.version_sizes(run).orderBy("version_seq").collect()]
    assert sizes == [7, 9, 9, 12, 15, 18]
    only = versions.version_out(run, run.invocations.where("inv_id = 'slice:1'"), run.nodes.where("node_id = 'summary:1'"))
    assert [(r.node_id, r.struct_id) for r in only.collect()] == [("summary:1", "s5")]
    assert node_set(tree.select(run.nodes, "//net")) == {"net:1", "net:2"}
    assert node_set(versions.version_out(run)) & {"net:1", "net:2"} == set()
    assert check.lineage_sound(run.with_(lineage=unified.expand(run))).isEmpty() and check.acyclic(run.lineage).isEmpty()


def test_interval_and_flow_visibility_agree(run):
    a = versions.visible(run, run.structures).select(versions.POSITIONED)
    b = versions.visible_branching(run, run.structures).select(versions.POSITIONED)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_models(run, spark):
    assert check.conforms(run, "unified") and check.conforms(run, "update")
    assert not check.conforms(run, "basic") and not check.conforms(run, "firing")
    serial = order_runs.order_runs(spark, SF, flow_mode="serial").only(run.structures)
    assert check.conforms(serial, "firing") and not check.conforms(serial, "basic") and check.conforms(serial, "unified")
    last = serial.structures.agg(F.max("version_seq")).first()[0]
    assert last == serial.invocations.count() + 1
    assert node_set(versions.version_out(serial)) == node_set(versions.version_out(run))


def test_compact_undoes_expand(run):
    expanded = run.with_(lineage=unified.expand(run))
    assert edge_set(unified.compact(expanded)) == edge_set(run.lineage)
    assert edge_set(unified.maker_labels(run.lineage.select("trace_id", "src", "dst"), run)) == edge_set(run.lineage)


def test_expansion_stays_in_the_version_read(spark):
    nodes = [("c", None, "coll", [], None, 1, None, {}), ("1", "c", "x", ["c"], None, 1, None, {}), ("2", "c", "x", ["c"], None, 1, None, {}), ("3", "c", "x", ["c"], "late", 3, None, {}), ("9", None, "p", [], "i", 2, None, {})]
    t = trace_of(spark, [("c", "i", "9")], nodes, [("s1", 1), ("s2", 2), ("s3", 3)], [("s1", "i"), ("s2", "late")], [("i", "s2"), ("late", "s3")])
    assert edge_set(unified.expand(t)) == {("c", "i", "9"), ("1", "i", "9"), ("2", "i", "9")}


def test_branches_delete_a_node_twice(spark):
    nodes = [("1", None, "x", [], None, 1, None, {})]
    t = trace_of(spark, [], nodes, [("s1", 1), ("s2", 2), ("s3", 2)], [("s1", "l"), ("s1", "r")], [("l", "s2"), ("r", "s3")], [("1", "l"), ("1", "r")])
    assert nested.deleters(t).first()["deleted_by"] == ["l", "r"]
    assert {r.struct_id for r in versions.visible_branching(t, t.structures).collect()} == {"s1"}


def test_deleting_a_collection_takes_its_subtree(spark):
    nodes = [("1", None, "c", [], None, 1, None, {}), ("2", "1", "c", ["1"], None, 1, None, {}), ("3", "2", "x", ["1", "2"], None, 1, None, {})]
    t = trace_of(spark, [], nodes)
    version = spark.createDataFrame([("t", "d", 2)], "trace_id string, inv_id string, version_seq int")
    gone = spark.createDataFrame([("t", "2", "d")], "trace_id string, node_id string, inv_id string")
    out = nested.apply_updates(t.nodes, t.nodes.limit(0), gone, version)
    assert {r.node_id: r.dead for r in out.collect()} == {"1": None, "2": 2, "3": 2}


def test_independent_invocations(spark):
    cols = "trace_id string, node_id string, parent_id string"
    root = spark.createDataFrame([("t", "r", None), ("t", "a", "r"), ("t", "b", "r")], cols)
    ins = spark.createDataFrame([("t", "x", "a", "i"), ("t", "y", "b", "j")], cols + ", inv_id string")
    dele = spark.createDataFrame([("t", "a", "j")], "trace_id string, node_id string, inv_id string")
    assert check.independent(root, ins, dele.limit(0), "i", "j")
    assert check.independent(root, ins, dele, "i", "j")  # the subtree goes either way
    move = spark.createDataFrame([("t", "x", "r", "i"), ("t", "y", "x", "j")], cols + ", inv_id string")
    assert not check.independent(root, move, dele.limit(0), "i", "j")
    scopes = spark.createDataFrame([("t", "i", "a", ["r"]), ("t", "j", "b", ["r"]), ("t", "k", "r", [])], "trace_id string, inv_id string, node_id string, ancestors array<string>")
    assert {(r.one, r.other) for r in check.scopes_overlap(scopes).collect()} == {("i", "k"), ("j", "k")}


def test_copy_semantics(run):
    copy = nested.as_copy(run)
    assert copy.count() == 23 * 2 + 24 and copy.select("node_id").distinct().count() == copy.count()
    assert copy.where("copied_from IS NULL").count() == run.nodes.count()


def test_replicate(run):
    out = nested.replicate(run.nodes, tree.select(run.nodes, "//summary"), 3)
    assert out.count() == run.nodes.count() + 2 * 9
    assert {r.node_id for r in tree.select(out, "//summary").collect()} == {"summary:1", "summary:1~2", "summary:1~3"}
    assert tree.select(out, "//summary/total").count() == 3


def test_paths(run):
    assert node_set(tree.select(run.nodes, "//summary//*")) == {"total:1", "range:1", *(f"{x}:{k}" for x in ("slice", "gfx") for k in (1, 2, 3))}
    assert {(r.attr, r.value) for r in tree.select(run.nodes, "//gfx[axis='y']/@*").collect()} == {("axis", "y")}
    assert node_set(tree.select(run.nodes, "/order/line/item")) == {"item:1", "item:2"}
    assert [r.node_id for r in tree.in_order(tree.select(run.nodes, "/order/*")).collect()] == ["line:1", "line:2", "summary:1"]
    for bad in ("order", "//", "//a[b]", "//@x/y"):
        with pytest.raises(ValueError):
            tree.parse_path(bad)


def test_baselines(run):
    assert baseline.blanket_counts(run).first()["n_pairs"] == 7 * 9 + 9 * 9 + 9 * 12 + 12 * 15 + 15 * 18
    assert baseline.blanket_elements(run).count() > 0
    assert baseline.transformer_counts(run).first()["n_pairs"] == baseline.transformer(run).count()
    from provtrail.stores.closure import closure

    quality = measure.dependency_quality(baseline.transformer(run), closure(unified.expand(run))).first()
    assert quality.n_spurious > 0 and quality.n_true == 52 * 2 + 15
    assert [r.n_nodes for r in measure.semantics_storage(run).orderBy("n_nodes").collect()] == [20, 70]


def test_layers_and_stats(spark):
    edges = layered.sized(spark, SF, 100)
    stats = measure.trace_stats(edges).first()
    assert stats.nodes == 100 and stats.longest == 24 and 4000 < stats.transitive <= 4950
    assert check.acyclic(edges).isEmpty()


def test_growth_and_conciseness(spark):
    line = measure.growth([1, 2, 3, 4], [2, 4, 6, 8])
    assert abs(line["slope"] - 2) < 1e-9 and line["unexplained"] < 1e-9 and abs(line["power"] - 1) < 1e-9
    assert [tuple(r) for r in measure.conciseness(spark, {"q": ("a ->> b", "x" * 91)}).collect()] == [("q", 7, 91, 13.0)]
    shorter = {r.name: r.ratio for r in measure.conciseness(spark, texts()).collect()}
    assert len(shorter) > 20 and all(r > 1 for r in shorter.values())


def test_conciseness_of_runs(spark):
    runs = spark.createDataFrame([(4, "1-URGENT"), (4, "1-URGENT"), (10, "5-LOW")], "k long, m string")
    got = measure.conciseness_of_runs(runs, {"q": ("item:{k} {m}", "'item:{k}' and m = '{m}' {m}"), "r": ("ab", "abcd")})
    assert {tuple(r) for r in got.collect()} == {("q", 3, 43, 103, 103 / 43), ("r", 3, 6, 12, 2.0)}
    assert set(run_texts()) == set(texts()) and "item:{k} ->> *" == run_texts()["w08"][0] and "m = '{m}'" in run_texts()["w15"][1]
    whole = QUERIES["conciseness"](spark, "/root/testdata/sf0.001")
    assert "lineitem" in whole._jdf.queryExecution().toString() and all(r.ratio > 1 and r.n_runs > 1000 for r in whole.collect())


def test_pages(spark):
    t = pages.page_runs(spark, SF)
    assert check.node_single_writer(t).isEmpty() and check.updates_only(t).isEmpty()
    out = versions.version_out(t)
    assert out.where("type IN ('script', 'nav', 'li')").isEmpty() and not out.where("type = 'digest'").isEmpty()
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "<p>a<br>b</i><div>c")], "page_id int, html string")
    assert {(r.trace_id, r.node_id) for r in pages.parse_pages(odd).collect()} == {("3", "p:1"), ("3", "br:2"), ("3", "div:3")}


def test_trace_round_trip(run, spark, tmp_path):
    io.write_trace(run, str(tmp_path / "t"))
    back = io.read_trace(spark, str(tmp_path / "t"))
    assert edge_set(back.lineage) == edge_set(run.lineage) and back.nodes.count() == 20
    run.lineage.write.json(str(tmp_path / "j"))
    assert edge_set(io.read_edges(spark, str(tmp_path / "j"), "json")) == edge_set(run.lineage)
    assert io.to_dot(run.lineage).count() == 19 and measure.storage_bytes(spark, str(tmp_path / "t")) > 0


def test_streams(spark):
    from provtrail.streaming import capture

    events = capture.token_stream(spark, SF)
    for name, frame, batch in (("s0", capture.stateless(events), event_stream(spark, SF, 0)), ("s2", capture.stateful(events, 2), event_stream(spark, SF, 2))):
        q = frame.writeStream.format("memory").queryName(name).outputMode("append").start()
        q.processAllAvailable()
        q.stop()
        got = spark.table(name)
        if name == "s2":
            assert got.exceptAll(batch).isEmpty() and batch.exceptAll(got).isEmpty()
        else:
            assert got.count() == batch.count()
    sink = capture.ClosureSink(spark)
    rows = lineage(spark, [("a", "i", "b"), ("b", "i", "c")])
    sink(rows.where("src = 'b'"), 0)
    sink(rows.where("src = 'a'"), 1)
    assert {(r.src, r.dst) for r in sink.closed.collect()} == {("a", "b"), ("b", "c"), ("a", "c")}


def test_entry_point(spark):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).columns == ["trace_id", "src", "inv_id", "dst"]


def test_cycles_and_longest_paths_in_and_out_of_tasks(spark):
    rng = random.Random(2)
    rows, want_cycle, want_long = [], set(), {}
    for t in range(12):
        edges = {(a, b) for b in range(1, 9) for a in range(b) if rng.random() < 0.4} | {(0, 1)}
        depth = {}
        for b in range(9):
            depth[b] = max((depth[a] + 1 for a, x in edges if x == b), default=0)
        want_long[f"t{t}"] = max(depth.values())
        rows += [(f"t{t}", f"n{a}", f"n{b}") for a, b in edges]
        if t % 3 == 0:
            rows += [(f"c{t}", "a", "b"), (f"c{t}", "b", "c"), (f"c{t}", "c", "b"), (f"c{t}", "c", "d"), (f"c{t}", None, "d")]
            want_cycle |= {(f"c{t}", "b", "c"), (f"c{t}", "c", "b"), (f"c{t}", "c", "d")}
    df = spark.createDataFrame(rows, "trace_id string, src string, dst string")
    for most in (1, 1000):
        assert {tuple(r) for r in check.acyclic(df, most).collect()} == want_cycle
        got = {r.trace_id: r.longest for r in measure.longest_path(df.where("trace_id LIKE 't%'"), most).collect()}
        assert got == want_long
    assert check.acyclic(df.limit(0)).isEmpty() and measure.longest_path(df.limit(0)).isEmpty()


def test_empty_traces_and_rows_without_ids(spark):
    from provtrail.operators import edges as ops
    from provtrail.plans import planner as plans

    empty = trace_of(spark, [])
    assert check.null_ids(empty).isEmpty() and versions.version_in(empty).isEmpty() and unified.expand(empty).isEmpty() and unified.compact(empty).isEmpty()
    assert tree.select(empty.nodes, "//a/b[c='d']").isEmpty() and nested.deleters(empty).isEmpty() and nested.as_copy(empty).isEmpty()
    assert baseline.coarse_structures(empty).isEmpty() and baseline.blanket_counts(empty).isEmpty() and baseline.transformer_counts(empty).isEmpty()
    for store in (plans.plain_store, plans.reduced_store):
        p = plans.Planner(empty, store(empty.lineage))
        assert p.ask("sources(* ->> [a] -> b)").isEmpty() and p.ask("exists(a ->> b)").isEmpty() and p.ask("(//x @in) - y").isEmpty()
    odd = [("a", "i:1", "b"), ("a", "i:1", "b"), (None, "i:1", "b"), ("b", None, "c"), ("b", "j:1", "c")]
    t = trace_of(spark, [e for e in odd if e[1]]).with_(lineage=spark.createDataFrame([("t", *e) for e in odd], empty.lineage.schema))
    assert {(r.name, r.n_rows) for r in check.null_ids(t).collect()} == {("lineage", 2)}
    clean = t.lineage.dropna()
    for store in (plans.plain_store, plans.reduced_store):
        found = plans.Planner(t, store(clean)).ask("a ->> c")
        assert found.count() == 2 and edge_set(found) == {("a", "i:1", "b"), ("b", "j:1", "c")} and node_set(ops.sinks(found)) == {"c"}
