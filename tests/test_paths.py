"""The Spark methods against brute force on a random graph with parallel edges, and the registered queries against DuckDB."""

import random
from collections import defaultdict

import duckdb
import pytest

from rxpath import queries as registered
from rxpath.operators import baselines, engine, local, paths
from rxpath.operators.pairs import pairs
from rxpath.plans.automaton import compile_dfa
from rxpath.plans.regex import parse_regex
from rxpath.sources import views

SF = "/root/testdata/sf0.001"
TEXTS = ["a*", "a·b*", "(a+b)*", "a*·b", "a·b", "(a·b)*", "a·(a+b)*·b", "(ε+a)·a*"]
r = random.Random(3)
EDGES = sorted({(u, r.choice("ab"), v) for u, v in ((r.randrange(7), r.randrange(7)) for _ in range(26)) if u != v})
ASKED = [(i * 100 + a * 10 + b, t, a, b) for i, t in enumerate(TEXTS) for a in range(3) for b in range(7)]


def brute(text, a, b):
    dfa, out, todo = compile_dfa(parse_regex(text)), set(), [((a,), (), 0)]
    step = dfa.step()
    while todo:
        p, w, s = todo.pop()
        if p[-1] == b and s in dfa.finals:
            out.add((p, w))
        todo += [((*p, y), (*w, x), step[s, x]) for u, x, y in EDGES if u == p[-1] and y not in p and (s, x) in step]
    return out


TRUTH = {q: brute(t, a, b) for q, t, a, b in ASKED}


@pytest.fixture(scope="module")
def graph(spark):
    return views.fixture(spark, EDGES)


@pytest.fixture(scope="module")
def asked(spark):
    return spark.createDataFrame(ASKED, "query_id long, regex string, source long, target long")


def test_reach(graph, asked):
    for got in (engine.reach(asked, graph), baselines.path_pair_reach(asked, graph, 6)):
        assert {x.query_id: x.reachable for x in got.collect()} == {q: bool(p) for q, p in TRUTH.items()}
    assert not [x for x in baselines.sampled_reach(asked, graph, 4).collect() if x.reachable and not TRUTH[x.query_id]]


def test_enumeration(graph, asked):
    part = asked.where("regex <> '(a·b)*'")
    for method in ("block", "certified"):
        got = defaultdict(set)
        for x in paths.search(part, graph, method)[0].collect():
            got[x.query_id].add((tuple(x.vertices), tuple(x.word)))
        assert all(got[q] == TRUTH[q] for q, t, _, _ in ASKED if t != "(a·b)*")


def test_pairs(graph):
    got = {tuple(x) for x in pairs(graph, "a·b*").collect()}
    assert {p for p in got if p[0] < 3} == {(a, b) for q, t, a, b in ASKED if t == "a·b*" and TRUTH[q]}


def test_graph_store(spark, graph, tmp_path):
    graph.save(str(tmp_path / "g"), "rx_saved_edges")
    assert spark.table("rx_saved_edges").count() == graph.edges.count()
    (tmp_path / "e.txt").write_text("# src label dst\n1\ta\t2\n2\tb\t2\n2\tb\t3\n")
    from rxpath.sources.graph import read_edges

    assert sorted(map(tuple, read_edges(spark, str(tmp_path / "e.txt"), "text").edges.collect())) == [(1, "a", 2), (2, "b", 3)]
    spark.sql("DROP TABLE rx_saved_edges")


@pytest.mark.parametrize("name", ["v_part_flow_stats", "v_user_flow_stats", "synth_labels", "classify_table1", "fig1_paths", "overlap_reach", "epsilon_pairs", "stream_word_match", "rx_match_words", "reach_q2", "enum_q2"])
def test_against_sql(spark, name):
    got = registered.QUERIES[name](spark, SF)
    con = duckdb.connect()
    for t in "nation region customer supplier orders lineitem events pages embeddings conversations documents".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = con.sql(registered.ORACLE_SQL[name])
    cols = sorted(got.columns)
    assert sorted(want.columns) == cols
    at = [want.columns.index(c) for c in cols]
    assert sorted(str(tuple(x[c] for c in cols)) for x in got.collect()) == sorted(str(tuple(x[i] for i in at)) for x in want.fetchall())


def test_vertex_identity(graph, asked, monkeypatch):
    truth = {(q, ">".join(map(str, p))) for q, found in TRUTH.items() for p, _ in found}
    assert {(x.query_id, x.path) for x in paths.enumerate_paths(asked, graph, "block", None, None, "vertices").collect()} == truth
    first = {(q, ">".join(map(str, p))) for q, found in TRUTH.items() for p in sorted({p for p, _ in found})[:2]}
    for most in (local.LOCAL_EDGES, 1):
        monkeypatch.setattr(local, "LOCAL_EDGES", most)
        assert {(x.query_id, x.path) for x in paths.enumerate_paths(asked, graph, "certified", 2, None, "vertices").collect()} == first
