"""Searches inside tasks: many levels in few jobs, and the same answers as the rounds of a graph too large for workers."""

from collections import defaultdict

import pytest

from rxpath import measures
from rxpath.operators import engine, local, paths
from rxpath.operators.pairs import pairs
from rxpath.sources import views
from rxpath.sources.graph import EdgeGraph

LINE = [(i, "a", i + 1) for i in range(40)] + [(7, "b", 9), (20, "b", 7), (30, "a", 12)]
ASK = [(1, "a*", 0, 40), (2, "b*·a*", 20, 40), (3, "(a+b)*", 0, 25), (4, "a*", 5, 5)]


@pytest.fixture(scope="module")
def graph(spark):
    return views.fixture(spark, LINE).stored()


@pytest.mark.parametrize("method", ["block", "certified", "auto"])
def test_enumeration_takes_few_jobs(spark, graph, method):
    q = spark.createDataFrame(ASK, "query_id long, regex string, source long, target long")
    jobs = {x.metric: x.value for x in measures.spark_counters(spark, lambda: paths.enumerate_paths(q, graph, method)).collect()}["jobs"]
    assert jobs < 40  # a round for each of 40 levels took over 80


def test_pairs_take_few_jobs(spark, graph):
    jobs = {x.metric: x.value for x in measures.spark_counters(spark, lambda: pairs(graph, "a*")).collect()}["jobs"]
    assert jobs < 30


def test_same_as_rounds(spark, graph, monkeypatch):
    small = views.fixture(spark, [e for e in LINE if 5 <= e[0] <= 9]).stored()
    q = spark.createDataFrame([(1, "a*", 5, 9), (2, "a·(a+b)*", 5, 10), (3, "a*", 6, 6), (4, "a*", 99, 6)], "query_id long, regex string, source long, target long")
    found = defaultdict(list)
    for most in (local.LOCAL_EDGES, 1):
        monkeypatch.setattr(local, "LOCAL_EDGES", most)
        found["paths"].append(sorted(map(str, paths.enumerate_paths(q, small, "auto").collect())))
        found["pairs"].append(sorted(map(tuple, pairs(small, "a·b*").collect())))
        found["states"].append(sorted(map(tuple, engine.candidates(q, small).collect())))
    assert all(a == b and a for a, b in found.values())


def test_vertex_identity_does_not_list_labels(spark):
    """Two vertex sequences, 2^30 label sequences: the budget ends a search that lists the labels before it meets the second."""
    ladder = [(i, x, i + 1) for i in range(30) for x in "ab"] + [(0, "a", 100), (100, "b", 30)]
    q = spark.createDataFrame([(1, "(a+b)*", 0, 30)], "query_id long, regex string, source long, target long")
    got = paths.enumerate_paths(q, views.fixture(spark, ladder), "block", None, None, "vertices", budget=10_000).collect()
    assert {x.path for x in got} == {">".join(map(str, range(31))), "0>100>30"} and len(got) == 2


def counted(spark, run):
    return {x.metric: x.value for x in measures.spark_counters(spark, run).collect()}


def test_short_searches_take_few_tasks(spark, graph):
    q = spark.createDataFrame(ASK, "query_id long, regex string, source long, target long")
    spark.conf.set("spark.sql.shuffle.partitions", "400")
    try:
        tasks = counted(spark, lambda: paths.enumerate_paths(q, graph, "exhaustive"))["tasks"]
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert tasks < 300  # a task for each of 400 partitions, whether it had a sub-query or not


def test_measured_methods_share_preparation(spark, graph):
    q = spark.createDataFrame(ASK, "query_id long, regex string, source long, target long")
    methods = ("exhaustive", "conflict", "block", "deviation")
    one, four = (counted(spark, lambda n=n: measures.enumeration_measures(graph, q, "Q", 10, methods[:n]))["jobs"] for n in (1, 4))
    assert four < 2.5 * one  # binding and broadcast once, not for each method


def told(status):
    return sorted((r.query_id, r.answers, r.visits, r.held, r.status) for r in status.collect())


@pytest.mark.parametrize("regex, limit, hops, budget", [("(a+b)*", None, None, None), ("a·(a+b)*·b", 2, None, None), ("(a+b)*", None, 4, None), ("a·(a+b)*·b", 1000, None, 5)])
def test_counting_tells_what_listing_tells(spark, regex, limit, hops, budget):
    ring = [(i, x, (i + d) % 6) for i in range(6) for x, d in (("a", 1), ("b", 1), ("b", 2))]
    graph = views.fixture(spark, ring).stored()
    asked = [(i, regex, s, t) for i, (s, t) in enumerate([(0, 3), (2, 1), (4, 4), (0, 99), (None, 3)])] + [(0, regex, 1, 5), (9, "b*", 0, 2)]
    q = spark.createDataFrame(asked, "query_id long, regex string, source long, target long")
    for method in ("block", "deviation" if hops is None else "auto"):
        listed = paths.search(q, graph, method, paths.Limits(limit, hops, budget))[1]
        assert told(paths.enumeration_status(q, graph, method, limit, hops, budget=budget)) == told(listed), method


def test_counting_takes_fewer_jobs(spark, graph):
    q = spark.createDataFrame(ASK[:1], "query_id long, regex string, source long, target long")
    listing, counting = (counted(spark, run)["jobs"] for run in (lambda: paths.search(q, graph, "block", paths.Limits(9))[1], lambda: paths.enumeration_status(q, graph, "block", 9)))
    assert counting < 0.7 * listing


def test_an_edge_given_twice_takes_no_answer_from_a_limit(spark):
    edges = spark.createDataFrame([(0, "a", 1), (0, "a", 1), (1, "a", 3), (0, "a", 2), (2, "a", 3)], "src long, label string, dst long")
    q = spark.createDataFrame([(1, "a*", 0, 3)], "query_id long, regex string, source long, target long")
    assert len(paths.enumerate_paths(q, EdgeGraph(edges), "block", 2).collect()) == 2


def test_long_searches_are_shared_out(spark, monkeypatch):
    """With no time for any search each gives the rest of it away after 64 states; the answers are those of one task."""
    ladder = [(i, x, i + d) for i in range(6) for x, d in (("a", 1), ("b", 1), ("a", 2))]
    g = views.fixture(spark, ladder).stored()
    q = spark.createDataFrame([(1, "(a+b)*", 0, 6)], "query_id long, regex string, source long, target long")
    alone = sorted(map(tuple, paths.enumerate_paths(q, g, "block", None).collect()))
    monkeypatch.setattr(paths, "SHARE", 0.0)
    few, many = (counted(spark, lambda n=n: paths.enumerate_paths(q, g, "block", n))["jobs"] for n in (10**6, None))
    assert sorted(map(tuple, paths.enumerate_paths(q, g, "block", None).collect())) == alone and len(alone) > 64 and many > few


def test_closures_of_pairs_are_not_broadcast(spark):
    """The size of a closure is not known before it is made; a join that took it for small would send it to the driver."""
    g = views.fixture(spark, LINE).stored()
    for regex, prefixes in (("a·a*", False), ("a·b·a*", True)):
        plan = pairs(g, regex)._jdf.queryExecution().toString()
        assert "MapInArrow" in plan and ("SortMergeJoin" in plan) == prefixes
        assert not any(x in plan for x in ("BroadcastHashJoin [sub", "BroadcastHashJoin [v#"))
