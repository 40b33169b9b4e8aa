"""Registered queries and operators do the whole job: no sources, hops or links are left out."""

import duckdb
import pytest

from rxpath import measures
from rxpath import queries as registered
from rxpath.operators import baselines, engine, paths
from rxpath.sources import views

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(str(tuple(x[c] for c in sorted(df.columns))) for x in df.collect())


def by_sql(sql, sf=SF):
    con = duckdb.connect()
    for t in "nation region customer supplier orders lineitem events pages embeddings conversations documents".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.sql(sql)
    at = [want.columns.index(c) for c in sorted(want.columns)]
    return sorted(str(tuple(x[i] for i in at)) for x in want.fetchall())


@pytest.mark.parametrize("name", ["pairs_closed", "pairs_prefix", "pairs_suffix", "pairs_sandwich", "pairs_baseline", "pairs_baseline_prefix", "bind_prefix", "bind_suffix"])
def test_all_sources(spark, name):
    got = rows(registered.QUERIES[f"{name}_all"](spark, SF))
    assert got == by_sql(registered.ORACLE_SQL[f"{name}_all"])
    assert set(by_sql(registered.ORACLE_SQL[name])) <= set(got)


@pytest.mark.parametrize("name", ["reach_q1", "reach_q4", "reach_q1_part", "candidates", "pairs_closed", "stream_standing_reach"])
def test_whole_tables(spark, name):
    sql = registered.ORACLE_SQL[f"{name}_whole"]
    assert not any(x in sql for x in ("2024-01-0", "1997-"))
    assert rows(registered.QUERIES[f"{name}_whole"](spark, SF)) == by_sql(sql)


def test_whole_prefix_pairs(spark):
    """view, then errors past the source: by breadth-first search in plain Python."""
    got = {tuple(x) for x in registered.QUERIES["pairs_prefix_whole"](spark, SF).collect()}
    edges = duckdb.sql(registered.oracle.VIEWS["user_flow"].replace("FROM events", f"FROM '{SF}/events.parquet'")).fetchall()
    want = set()
    for a, label, b in edges:
        seen, todo = {b}, [b] if label == "view" else []
        while todo:
            v = todo.pop()
            want.add((a, v))
            new = {y for x, w, y in edges if x == v and w == "error"} - seen - {a}
            seen |= new
            todo += new
    assert got == want and len(got) > len(by_sql(registered.ORACLE_SQL["pairs_prefix_all"]))


CHAIN = [(i, "a", i + 1) for i in range(8)] + [(20, "a", 21)]
CHAIN_ASK = [(1, "a*", 0, 8), (2, "a*", 0, 4), (3, "a*", 0, 21), (4, "a*", 20, 8)]


def test_cap_leaves_null(spark):
    g = views.fixture(spark, CHAIN)
    q = spark.createDataFrame(CHAIN_ASK, "query_id long, regex string, source long, target long")
    truth = {1: True, 2: True, 3: False, 4: False}
    for run in (baselines.path_pair_reach, engine.searched):
        got = {x.query_id: x.reachable for x in run(q, g, 4).collect()}
        assert got[1] is None and got[2] is True and all(v in (truth[k], None) for k, v in got.items())
        assert {x.query_id: x.reachable for x in run(q, g, 100).collect()} == truth
    assert {x.query_id: x.reachable for x in baselines.path_pair_reach(q, g).collect()} == truth


@pytest.mark.parametrize("name", ["enum_certified", "reach_path_pair", "reach_exhaustive"])
def test_uncapped(spark, name):
    assert rows(registered.QUERIES[f"{name}_uncapped"](spark, SF)) == by_sql(registered.ORACLE_SQL[f"{name}_uncapped"])
    if name == "enum_certified":
        assert registered.ORACLE_SQL[f"{name}_uncapped"] == registered.ORACLE_SQL["enum_block"]


@pytest.mark.parametrize("method", ["exhaustive", "conflict", "certified", "auto"])
def test_limit_counts_answers_within_hops(spark, method):
    g = views.fixture(spark, [(0, "a", 1), (1, "b", 2), (2, "b", 3), (3, "b", 9), (1, "b", 9), (9, "c", 10), (20, "b", 21), (21, "b", 22), (22, "b", 29), (20, "b", 25), (25, "b", 29)])
    q = spark.createDataFrame([(1, "a·b*·c", 0, 10), (2, "b*", 20, 29)], "query_id long, regex string, source long, target long")
    for most, want in ((3, {(1, "0>1>9>10"), (2, "20>21>22>29")}), (2, {(2, "20>25>29")})):
        got = paths.enumerate_paths(q, g, method, limit=1, max_hops=most)
        assert {(x.query_id, x.path) for x in got.collect()} == want


def test_doc_sim(spark, tmp_path):
    text = lambda i: "\n".join(["own line of document %d" % i] + ["  shared by three documents"] * (i < 3) + ["shared by all of the documents "])
    spark.createDataFrame([(i, text(i)) for i in range(25)], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {(x.src, x.dst) for x in views.doc_sim(spark, str(tmp_path)).edges.collect()}
    assert {x for x in got if min(x) >= 0} == {(a, b) for a in range(3) for b in range(3) if a != b}
    assert len({min(x) for x in got if min(x) < 0}) == 1 and len(got) == 6 + 50
    sf = "/root/testdata/sf0.01"
    assert rows(registered.QUERIES["doc_sim_stats"](spark, sf)) == by_sql(registered.ORACLE_SQL["doc_sim_stats"], sf)


def test_memory_counts_halves_without_answers(spark):
    q = spark.createDataFrame([(1, "a*", 0, 21)], "query_id long, regex string, source long, target long")
    got = {(x.method, x.metric): x.value for x in measures.extra_memory(views.fixture(spark, CHAIN), q, 4).collect()}
    # forward halves 0, 0>1, 0>1>2; backward halves 21, 21<20 in the one accepting state; partial paths of 0 to 4 hops
    assert got["path_pair", "rows"] == 5 and got["path_pair", "bytes"] == 8 * (1 + 2 + 3 + 1 + 2)
    assert got["exhaustive", "rows"] == 5 and got["exhaustive", "bytes"] == 8 * (1 + 2 + 3 + 4 + 5)


@pytest.mark.parametrize("name", ["reach_witness_len", "shortest_len"])
def test_lengths_beyond_thirty_hops(spark, tmp_path, name):
    """A line of 36 users: the SQL counts walks of 30 hops at most, the uncapped form all of them."""
    duckdb.sql(f"COPY (SELECT i AS event_id, TIMESTAMP '2024-01-01' + INTERVAL 1 MINUTE * i AS ts, i AS user_id, 'click' AS event_type FROM range(36) x(i)) TO '{tmp_path}/events.parquet'")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    want = sorted(con.sql(registered.ORACLE_SQL[name]).fetchall())
    assert sorted(map(tuple, registered.QUERIES[name](spark, str(tmp_path)).collect())) == want
    whole = sorted(map(tuple, registered.QUERIES[f"{name}_uncapped"](spark, str(tmp_path)).collect()))
    assert set(want) < set(whole) and max(n for _, n in whole) > 30


@pytest.mark.parametrize("name", ["classify_table1", "coverage_total", "explain_families", "simplified", "overlap_reach", "epsilon_pairs"])
def test_given_tables_are_read(spark, name):
    """These once ran on made-up rows; their plans read a table now, with the rows of their SQL."""
    got = registered.QUERIES[name](spark, SF)
    if name not in ("overlap_reach", "epsilon_pairs"):  # those read their view when it is stored
        assert any(x.endswith("events.parquet") for x in got.inputFiles())
    assert rows(got) == by_sql(registered.ORACLE_SQL[name]) and rows(got)


def test_overlap_of_prefix_and_suffix(spark):
    g = views.fixture(spark, [(0, "a", 1), (1, "a", 2), (2, "b", 3), (3, "c", 1), (1, "c", 5)])
    q = spark.createDataFrame([(1, "a·a·b*·c·c", 0, 5)], "query_id long, regex string, source long, target long")
    assert [tuple(x) for x in engine.reach(q, g).collect()] == [(1, False)]


def test_prefix_pairs_of_every_source(spark):
    """pairs_prefix once asked the vertices with v % 7 = 3 alone."""
    got = rows(registered.QUERIES["pairs_prefix"](spark, SF))
    assert "% 7" not in registered.ORACLE_SQL["pairs_prefix"] and got == by_sql(registered.ORACLE_SQL["pairs_prefix"])
    assert {int(x.split(", ")[1].strip("()")) % 7 for x in got} - {3}
