"""Sources, functions, limits and odd inputs of the path engine."""

import random

import pytest
from pyspark.sql import functions as F

from rxpath import measures, scratch
from rxpath.functions.match import path_query, register
from rxpath.operators import baselines, engine, paths
from rxpath.operators.pairs import pairs
from rxpath.plans.automaton import compile_dfa
from rxpath.plans.regex import parse_regex, simplify
from rxpath.sources import edge_source, views
from rxpath.sources.graph import edge_set, write_paths
from rxpath.sources.graph import EdgeGraph
from rxpath.workload import random_sandwich

ASK = "query_id long, regex string, source long, target long"


def test_simplify_keeps_the_language():
    for seed in range(60):
        r = random.Random(seed)
        rx = lambda depth: r.choice("abε") if depth == 0 else r.choice(["({}+{})", "{}·{}", "({}+{}·{})"]).format(*(rx(depth - 1) for _ in range(3)))
        text = rx(3)
        a, b = compile_dfa(parse_regex(text)), compile_dfa(simplify(parse_regex(text)))
        assert (sorted(a.moves), a.finals) == (sorted(b.moves), b.finals), text
    for seed in range(40):
        text = random_sandwich(["a", "b", "c"], seed)
        a, b = compile_dfa(parse_regex(text)), compile_dfa(simplify(parse_regex(text)))
        assert (sorted(a.moves), a.finals) == (sorted(b.moves), b.finals), text


def test_edge_list_source(spark, tmp_path, monkeypatch):
    rows = [(i, "abc"[i % 3], i + 1) for i in range(5000)]
    one, two = tmp_path / "one.tsv", tmp_path / "two.tsv"
    one.write_text("# a comment\n\n" + "".join(f"{a}\t{x}\t{b}\n" for a, x, b in rows[:3000]))
    two.write_text("\n".join(f"{a}\t{x}\t{b}" for a, x, b in rows[3000:]))
    reader = edge_source.EdgeListReader({"paths": f"{one},{two}", "labels": "b,a"})
    monkeypatch.setattr(edge_source, "RUN", 1000)  # lines that begin in one run and end in the next are read once
    assert sorted(x[:3] for run in reader.partitions() for x in reader.read(run)) == rows and len(reader.partitions()) > 20
    edge_source.register(spark)
    got = spark.read.format("rx_edges").option("paths", f"{one},{two}").option("labels", "b,a").load()
    assert sorted(tuple(x) for x in got.collect()) == [(a, x, b, {"b": 0, "a": 1}.get(x)) for a, x, b in rows]
    assert spark.read.format("rx_edges").option("paths", f"{one},{two}").option("only", "c").load().count() == sum(x == "c" for _, x, _ in rows)


def test_odd_edges_and_queries(spark):
    """Null ends and labels, self-loops, repeated rows and extra columns; null and repeated queries; nothing at all."""
    raw = [(1, "a", 2, "x"), (1, "a", 2, "y"), (2, "a", 3, None), (None, "a", 3, ""), (3, None, 4, ""), (3, "a", None, ""), (2, "a", 2, "")]
    g = EdgeGraph(edge_set(spark.createDataFrame(raw, "src long, label string, dst long, rx string")))
    assert sorted(map(tuple, g.edges.collect())) == [(1, "a", 2), (2, "a", 3)]
    q = spark.createDataFrame([(1, "a*", 1, 3), (1, "a*", 3, 1), (2, "a*", 1, 4), (3, "a*", None, 3), (4, "a*", 1, None), (5, "a*", 9, 9)], ASK).withColumn("rx", F.lit("extra")).withColumn("sub", F.lit(0))
    want = {1: True, 2: False, 3: False, 4: False, 5: True}
    assert {r.query_id: r.reachable for r in engine.reach(q.drop("rx"), g).collect()} == want
    found = sorted((r.query_id, r.path) for r in paths.enumerate_paths(q.drop("rx"), g).collect())
    assert found == [(1, "1>2>3"), (5, "9")]
    nothing = EdgeGraph(g.edges.where("false"))
    assert {r.query_id: r.reachable for r in engine.reach(q.drop("rx"), nothing).collect()} == {**want, 1: False}
    none = spark.createDataFrame([], ASK)
    assert engine.reach(none, g).collect() == [] == paths.enumerate_paths(none, g).collect() and pairs(nothing, "a·a*").collect() == []


@pytest.mark.parametrize("method", ["certified", "auto"])
def test_caps_limits_and_any_expression(spark, method):
    edges = [(u, x, v) for u in range(4) for v in range(4) if u != v for x in "ab" if (u + v) % 3 or x == "a"]
    g = views.fixture(spark, edges)
    q = spark.createDataFrame([(1, "a*", 0, 3), (2, "a·b*", 0, 3), (3, "(a·b)*", 0, 3)], ASK)
    got = {m: sorted((r.query_id, r.path, r.word) for r in paths.enumerate_paths(q, g, method, None, m).collect()) for m in (2, None)}
    assert [x for x in got[None] if x[2].count(".") < 2] == got[2] and {x[0] for x in got[None]} == {1, 2, 3}
    status = {r.query_id: (r.answers, r.status) for r in paths.enumeration_status(q.where("query_id < 3"), g, method, 2).collect()}
    assert status == {1: (2, "limit"), 2: (2, "limit")}
    if method not in ("certified", "auto"):
        assert {r.status for r in paths.enumeration_status(q.where("query_id = 1"), g, method, None, budget=3).collect()} == {"budget"}
    late = {r.status for r in paths.enumeration_status(q.where("query_id = 1"), g, method, None, deadline=0.0).collect()}
    assert late == {"timeout"}


def test_witness_and_schedules(spark):
    r = random.Random(9)
    edges = sorted({(u, r.choice("ab"), v) for u, v in ((r.randrange(5), r.randrange(5)) for _ in range(12)) if u != v})
    g = views.fixture(spark, edges)
    q = spark.createDataFrame([(10 * s + t, x, s, t) for x in ("a·(a+b)*",) for s in (0, 1) for t in range(5)], ASK)
    for x in ("a·(a+b)*",):
        own = q.where(F.col("regex") == x)
        every = {}
        for p in paths.search(own, g, "exhaustive")[0].collect():
            every.setdefault(p.query_id, []).append((len(p.word), list(zip(p.vertices[1:], p.word, strict=True)), p.vertices, p.word))
        got = {p.query_id: (p.path, p.word, p.hops) for p in paths.witness(own, g).collect()}
        assert got == {k: (">".join(map(str, v)), ".".join(w), n) for k, (n, _, v, w) in ((k, min(v)) for k, v in every.items())}
        for way in ({"schedule": "alternate"},):
            assert {a.query_id for a in engine.reach(own, g, **way).collect() if a.reachable} == set(every)


def test_rounds_do_not_shuffle_the_edges(spark):
    """A small frontier is broadcast to the edges: between their scan and the join there is no exchange."""
    g = views.fixture(spark, [(i, "a", i + 1) for i in range(50)]).stored()
    t = engine.tables(spark, {0: parse_regex("a*")})
    front = spark.createDataFrame([(0, 0, 3, 0)], "sub long, rx int, v long, a int")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = engine.step(front, g.edges, t.moves, True, 1)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan and "hashpartitioning" not in plan


def test_measures_tell_true_from_false(spark):
    g = views.fixture(spark, [(i, "a", i + 1) for i in range(3)])
    q = spark.createDataFrame([(1, "a*", 0, 2, True), (2, "a*", 2, 0, False), (3, "a*", 1, 3, True)], f"{ASK}, expected boolean")
    got = {(x.method, x.metric): x.value for x in measures.reach_measures(g, q, "Q1", 4).collect()}
    assert got["batch", "queries_TQ"] == 2 and got["batch", "queries_FQ"] == 1
    assert got["visit_once", "recall"] == got["path_pair", "recall"] == 1.0
    assert all(got[m, "false_positives"] == 0 for m in measures.REACH_METHODS) and got["path_pair", "times_visit_once_TQ"] > 0
    ends = {(x.method, x.metric): x.value for x in measures.enumeration_measures(g, q.drop("expected"), "Q1", 10, ("block", "conflict")).collect()}
    assert all(ends[m, "paths"] == 2 and ends[m, "ended_done"] == 3 for m in ("block", "conflict"))


def test_sinks_facade_and_release(spark, tmp_path):
    g = views.fixture(spark, [(0, "a", 1), (1, "a", 2)])
    g.edges.createOrReplaceTempView("rx_test_edges")
    assert sorted(map(tuple, path_query(spark, "pairs", "rx_test_edges", "a·a").collect())) == [(0, 2)]
    assert path_query(spark, "reach", "rx_test_edges", "a*", 0, 2).first().reachable
    write_paths(path_query(spark, "paths", "rx_test_edges", "a*", 0, 2), str(tmp_path / "p"), "text")
    assert [r.value for r in spark.read.text(str(tmp_path / "p")).collect()] == ["0\t0>1>2"]
    register(spark)
    assert spark.sql("SELECT rx_match(array('a', 'b'), 'a·b*') AS m").first().m
    assert baselines.approx_diameter(g, 10) == 2
    root = scratch.application_dir(spark)
    there = lambda: spark.sparkContext._jvm.org.apache.hadoop.fs.Path(root)
    fs = there().getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    assert fs.exists(there())
    scratch.release(spark)
    assert not fs.exists(there())


def test_walks_from_one_source_share_a_closure(spark, monkeypatch):
    seeds = []
    own = baselines.closure
    monkeypatch.setattr(baselines, "closure", lambda rounds, s, *a, **k: (seeds.append(s.count()), own(rounds, s, *a, **k))[1])
    ask = [(i, "0*·1*" if i % 2 else "0*", i % 3, i % 8) for i in range(48)] + [(90, "0*", None, 3), (91, "0*", 0, None), (92, "0*", 0, 0)]
    edges = {(r.src, r.label, r.dst) for r in views.fig1(spark).edges.collect()}
    got = {r.query_id: r.reachable for r in baselines.walk_reach(spark.createDataFrame(ask, ASK), views.fig1(spark)).collect()}
    for i, x, a, b in ask:
        seen = todo = {(a, 0)}
        while todo:
            todo = {(w, max(k, int(y))) for v, k in todo for u, y, w in edges if u == v and int(y) >= k and (y == "0" or "1" in x)} - seen
            seen = seen | todo
        assert got[i] == (a is not None and b is not None and any(v == b for v, _ in seen)), (i, x, a, b)
    assert seeds == [7]  # three sources and a null one under two expressions


def test_nearest_vectors_without_a_join_of_all(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(views, "KNN_BLOCK", 64)
    r = random.Random(3)
    rows = [(i, [r.gauss(0, 1) for _ in range(6)], i % 4) for i in range(300)]
    rows += [(300 + i, rows[i % 5][1], 1) for i in range(20)]  # ties
    rows += [(400, None, 1), (401, [1.0, None, 0.0, 0.0, 0.0, 0.0], 2), (402, [1.0, 2.0], 0), (403, [2.0, 4.1], 0), (404, [float("nan")] * 6, 1)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    g = views.vec_knn(spark, f"file://{tmp_path}")
    assert "Cartesian" not in (plan := g.edges._jdf.queryExecution().optimizedPlan().toString()) and "src#" in plan and "arrow" in plan.lower()
    v = spark.read.parquet(f"file://{tmp_path}/embeddings.parquet").select("vec_id", F.col("embedding").cast("array<double>").alias("e"), F.col("label").cast("string").alias("label"))
    assert {tuple(x) for x in g.edges.collect()} == {tuple(x) for x in views._nearest(v, None, 3).edges.collect()}
