"""Enumeration: exhaustive frontiers, kernels on candidate subgraphs, the certified frontier, and the framework around them."""

from __future__ import annotations

import time
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rxpath.plans.automaton import compile_dfa
from rxpath.plans.regex import parse_regex
from rxpath.scratch import Rounds
from rxpath.sources.graph import EdgeGraph

from .engine import Batch, Tables, closure, expressions_of, numbered, on_workers, step, tables
from .kernels import Search, by_vertices, spread
from .local import Way, local_listing

#: Product edges of one sub-query up to which "auto" gives it to one task; above, the certified frontier takes it.
KERNEL_EDGES = 1_000_000
METHODS = ("exhaustive", "conflict", "block", "deviation", "certified")
#: Answers of one Arrow batch that a kernel returns.
BATCH = 4096
_FOUND = "sub long, vertices array<bigint>, word array<string>, visits long, held long, status string, seconds double"
_SHARED = f"{_FOUND}, states array<int>"
#: Seconds after which the search of a sub-query without limits gives away what is left of it, for other tasks to take up.
SHARE = 2.0
_COUNTED = "sub long, n long, visits long, held long, status string, seconds double"


@dataclass(frozen=True)
class Limits:
    """What ends the search of a query: answers, edges of a path, states entered by a kernel, seconds. merge: parallel edges are
    one, so an answer is a vertex sequence, its word is nulls, and a kernel may enter vertices without a choice with the next state."""

    limit: int | None = None
    max_hops: int | None = None
    budget: int | None = None
    deadline: float | None = None
    merge: bool = False


def in_order():
    """Paths compare as the kernels find them: by the first vertex, then label, in which they differ."""
    return F.arrays_zip(F.slice("vertices", 2, F.size("word")).alias("v"), F.col("word").alias("w"))


class _Clock:
    def __init__(self, seconds: float | None):
        self.until = None if seconds is None else time.monotonic() + seconds

    def over(self) -> bool:
        return self.until is not None and time.monotonic() > self.until


@dataclass(frozen=True)
class Found:
    """paths: (query_id, vertices, word). open: queries whose search stopped at the hop cap with partial paths left. held: all partial paths saved."""

    paths: DataFrame
    open: DataFrame
    held: DataFrame


def simple_paths(queries: DataFrame, graph: EdgeGraph, max_hops: int | None, prune: bool = False, deadline: float | None = None, merge: bool = False) -> Found:
    """Exhaustive search for any expression: all simple paths of at most max_hops edges, level by level, until the deadline.
    merge: of those that differ in labels alone and end in the same state, one goes on."""
    texts = expressions_of(queries)
    t = tables(queries.sparkSession, {i: parse_regex(x) for i, x in enumerate(texts)})
    rounds, edges, clock = Rounds(queries.sparkSession), graph.where(t.labels).edges, _Clock(deadline)
    q = numbered(queries, [(x, i) for i, x in enumerate(texts)])
    more = F.col("v") != F.col("target")
    front, seen = rounds.counted(q.select("query_id", "rx", "target", F.col("source").alias("v"), F.lit(0).alias("a"), F.array("source").alias("vertices"), F.array().cast("array<string>").alias("word")), open=more)
    done = lambda x: x.where("v = target").join(t.finals, ["rx", "a"], "left_semi").select("query_id", "vertices", "word")
    out, held = done(front), front
    live = None
    if prune:
        seeds = q.join(t.finals, "rx").select(F.col("query_id").alias("sub"), "rx", F.col("target").alias("v"), "a")
        live = rounds.save(closure(rounds, seeds, edges, t, forward=False).select(F.col("sub").alias("query_id"), "v", "a"))
    hops = 0
    while seen["open"] and (max_hops is None or hops < max_hops) and not clock.over():
        hops += 1
        nxt = step(front.where(more), edges, t.moves).where(~F.array_contains("vertices", F.col("nv")))
        nxt = nxt.select("query_id", "rx", "target", F.col("nv").alias("v"), F.col("na").alias("a"), F.array_append("vertices", F.col("nv")).alias("vertices"), F.array_append("word", F.col("label")).alias("word"))
        if live is not None:
            nxt = nxt.join(live, ["query_id", "v", "a"], "left_semi").select(nxt.columns)
        front, seen = rounds.counted(nxt.dropDuplicates(["query_id", "rx", "vertices", "a"]) if merge else nxt, open=more)
        out, held = out.unionByName(done(front)), held.unionByName(front)
    return Found(out, front.where(more).select("query_id"), held)


def product_edges(rounds: Rounds, subs: DataFrame, edges: DataFrame, t: Tables) -> DataFrame:
    """(sub, origin, goal, rx, v, a, label, nv, na): the product edges that lie on some way from origin to goal."""
    back = closure(rounds, subs.join(t.finals, "rx").select("sub", "rx", "banned", F.col("goal").alias("v"), "a"), edges, t, forward=False)
    ahead = closure(rounds, subs.select("sub", "rx", "banned", F.col("origin").alias("v"), F.lit(0).alias("a")), edges, t)
    live = rounds.save(ahead.join(back.select("sub", "v", "a"), ["sub", "v", "a"], "left_semi").select("sub", "rx", "v", "a"))
    out = step(live, edges, t.moves)
    return out.join(live.select("sub", F.col("v").alias("nv"), F.col("a").alias("na")), ["sub", "nv", "na"], "left_semi").join(subs.select("sub", "origin", "goal", "hops_left"), "sub")


def _answers(sub: int, search: Search, method: str, merged: bool = False) -> Iterator[pa.RecordBatch]:
    """Batches of answers; the last row tells how the search went."""
    kinds = (pa.int64(), pa.list_(pa.int64()), pa.list_(pa.string()), pa.int64(), pa.int64(), pa.string(), pa.float64())
    names = ["sub", "vertices", "word", "visits", "held", "status", "seconds"]
    rows = []
    for vertices, word in search.answers(method):
        if merged:
            vertices, word = spread(vertices, word)
        rows.append((sub, vertices, word, None, None, None, None))
        if len(rows) == BATCH:
            yield pa.record_batch([pa.array(x, k) for x, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
            rows = []
    rows.append((sub, None, None, search.visits, search.held, search.status, search.seconds))
    yield pa.record_batch([pa.array(x, k) for x, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)


def _found(sub: int, adj: dict, origin: int, goal: int, finals: frozenset, hops: int | None, method: str, x: Limits) -> Iterator[pa.RecordBatch]:
    if x.merge:  # hops and the shortest first are counted edge by edge
        adj, finals, _ = by_vertices(adj, origin, goal, finals, hops is None and method != "deviation")
    yield from _answers(sub, Search(adj, origin, goal, finals, x.limit, hops, x.budget, x.deadline), method, x.merge)


def _kernel(method: str, finals: dict[int, frozenset], limits: Limits):
    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sub, adj, first = key[0].as_py(), defaultdict(list), None
        for batch in batches:
            columns = {n: batch.column(n).to_pylist() for n in ("v", "a", "label", "nv", "na")}
            for v, a, label, nv, na in zip(*columns.values(), strict=True):
                adj[v, a].append((label, nv, na))
            first = first or {n: batch.column(n)[0].as_py() for n in ("origin", "goal", "rx", "hops_left")}
        for nxt in adj.values():
            nxt.sort(key=lambda e: (e[1], e[0], e[2]))
        yield from _found(sub, dict(adj), first["origin"], first["goal"], finals[first["rx"]], first["hops_left"], method, limits)

    return run


@dataclass(frozen=True)
class _InTask:
    """The search of one sub-query, or of a part of it, on a graph that the workers hold: `method`, and `beyond` for those that are large."""

    method: str
    beyond: str
    finals: dict[int, frozenset]
    limits: Limits
    share: float | None = None

    def searched(self, way: Way, adj, origin, goal, hops, large) -> tuple[Search, str, list | None]:
        x, finals, method, sets = self.limits, self.finals[way.rx], self.beyond if large else self.method, None
        if x.merge:  # hops and the shortest first are counted edge by edge
            adj, finals, sets = by_vertices(adj, origin, goal, finals, hops is None and method != "deviation", frozenset(way.states))
        return Search(adj, origin, goal, finals, x.limit, hops, x.budget, x.deadline, 0 if x.merge else way.states[0], self.share), method, sets

    def __call__(self, way, adj, origin, goal, hops, large, vertex, label) -> Iterator[pa.RecordBatch]:
        search, method, sets = self.searched(way, adj, origin, goal, hops, large)
        rows, names = _Rows(way, vertex, label), label
        for vertices, word in search.answers(method):
            rows.add(*(spread(vertices, word) if sets else (vertices, word)))
            if rows.n == BATCH:
                yield rows.batch()
        answers, ways = search.rest() if search.status == "rest" else ((), ())
        for vertices, word in answers:
            rows.add(*(spread(vertices, word) if sets else (vertices, word)))
            if rows.n == BATCH:
                yield rows.batch()
        if rows.n:
            yield rows.batch()
        left = []
        for vertices, word, state in ways:
            vertices, word = spread(vertices, word) if sets else (vertices, [names[x] for x in word])
            left.append((way.sub, way.passed + vertex[vertices].tolist(), way.said + word, None, None, None, None, sorted(sets[state]) if sets else [state]))
        left.append((way.sub, None, None, search.visits, search.held, "done" if search.status == "rest" else search.status, search.seconds, None))
        yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*left, strict=True), _Rows.KINDS, strict=True)], names=_Rows.NAMES)


class _Rows:
    """Answers of a way, made into one Arrow batch at a time. vertex, label: what the search's numbers stand for."""

    NAMES = ("sub", "vertices", "word", "visits", "held", "status", "seconds", "states")
    KINDS = (pa.int64(), pa.list_(pa.int64()), pa.list_(pa.string()), pa.int64(), pa.int64(), pa.string(), pa.float64(), pa.list_(pa.int32()))

    def __init__(self, way: Way, vertex, label):
        self.way, self.vertex, self.label = way, vertex, pa.array(label, pa.string())
        self.before = np.searchsorted(vertex, way.passed).tolist()
        at = {x: i for i, x in enumerate(label)}
        self.said = [at[x] if x is not None else None for x in way.said]
        self.clear()

    def clear(self) -> None:
        self.n, self.vertices, self.word, self.ends, self.word_ends = 0, [], [], [0], [0]

    def add(self, vertices: list, word: list) -> None:
        self.n += 1
        self.vertices += self.before
        self.vertices += vertices
        self.word += self.said
        self.word += word
        self.ends.append(len(self.vertices))
        self.word_ends.append(len(self.word))

    def batch(self) -> pa.RecordBatch:
        vertices = pa.ListArray.from_arrays(pa.array(self.ends, pa.int32()), pa.array(self.vertex[np.array(self.vertices, np.int64)], pa.int64()))
        word = pa.ListArray.from_arrays(pa.array(self.word_ends, pa.int32()), self.label.take(pa.array(self.word, pa.int32())))
        out = [pa.array(np.full(self.n, self.way.sub, np.int64)), vertices, word, *(pa.nulls(self.n, k) for k in self.KINDS[3:])]
        self.clear()
        return pa.RecordBatch.from_arrays(out, names=self.NAMES)


@dataclass(frozen=True)
class _CountInTask(_InTask):
    """The same search, of which one row tells how many answers it gave and how it went."""

    def __call__(self, way, adj, origin, goal, hops, large, vertex, label) -> Iterator[pa.RecordBatch]:
        search, method, _ = self.searched(way, adj, origin, goal, hops, large)
        n = sum(1 for _ in search.answers(method))
        yield pa.RecordBatch.from_pydict({"sub": [way.sub], "n": [n], "visits": [search.visits], "held": [search.held], "status": [search.status], "seconds": [search.seconds]})


def _paths_in_tasks(batch: Batch, subs: DataFrame, graph, method: str, limits: Limits, most: int | None = None) -> DataFrame:
    """As core_paths: the workers hold the graph. Searches that take long give away what is left of them, and the next job deals it
    over all tasks; one with few long sub-queries would else keep few tasks busy."""
    finals = {i: compile_dfa(s.core).finals for i, s in batch.sandwiches.items()}
    if method == "block" and limits.max_hops is not None:
        method = "exhaustive"
    search, rounds, todo, saved = _InTask(method, "certified", finals, limits, SHARE), batch.rounds, subs, []
    own = subs.select("sub", "rx", "goal", "banned", F.col("hops_left").alias("hops"))
    while True:
        found, seen = rounds.counted(local_listing(graph, todo, search, _SHARED, most), left=F.col("states").isNotNull())
        saved.append(rounds.path())
        if not seen["left"]:
            break
        todo = found.where("states IS NOT NULL").join(own, "sub").select(
            "sub", "rx", F.element_at("vertices", -1).alias("origin"), "goal", "banned", (F.col("hops") - F.size("word")).alias("hops_left"),
            F.slice("vertices", F.lit(1), F.size("vertices") - 1).alias("passed"), F.col("word").alias("said"), "states",
        )
    every = rounds.spark.read.schema(found.schema).parquet(*saved).where("states IS NULL").drop("states")
    return every.unionByName(_without_edges(subs, finals))


def _without_edges(subs: DataFrame, finals: dict[int, frozenset]) -> DataFrame:
    nullable = [i for i, f in finals.items() if 0 in f]
    same = subs.where((F.col("origin") == F.col("goal")) & F.col("rx").isin(nullable))
    return _plain(same.select("sub", F.array("origin").alias("vertices"), F.array().cast("array<string>").alias("word")))


def core_paths(batch: Batch, subs: DataFrame, method: str, limits: Limits, edges: DataFrame | None = None) -> DataFrame:
    """(sub, vertices, word, visits, held, status, seconds) by a kernel: one task holds the candidate subgraph of one sub-query,
    and gives its answers in batches. Under a hop cap block-and-release would block states that a shorter way could still use:
    there, exhaustive search of the candidates takes its place."""
    if method == "block" and limits.max_hops is not None:
        method = "exhaustive"
    t, own = batch.core()
    finals = {i: compile_dfa(s.core).finals for i, s in batch.sandwiches.items()}
    if edges is None:
        graph = on_workers(batch.rounds, own, t)
        if graph is not None:
            return _paths_in_tasks(batch, subs, graph, method, limits)
        edges = product_edges(batch.rounds, subs, own, t)
    found = edges.groupBy("sub").applyInArrow(_kernel(method, finals, limits), _FOUND)
    trivial = _without_edges(subs, finals)
    return batch.rounds.save(found.join(trivial.select("sub"), "sub", "left_anti").unionByName(trivial))


def _plain(rows: DataFrame) -> DataFrame:
    """Answers (sub, vertices, word) that no kernel has counted."""
    return rows.withColumns({"visits": F.lit(None).cast("long"), "held": F.lit(None).cast("long"), "status": F.lit(None).cast("string"), "seconds": F.lit(None).cast("double")})


def certified_paths(batch: Batch, subs: DataFrame, limits: Limits) -> DataFrame:
    """As core_paths: a partial path goes on only if the core still joins its end to the goal past its own vertices within the
    hops left.

    For a closed core that certificate is a visit-once reach, its level is the length of a shortest way on, and every
    kept partial ends in an answer, so a limit of n needs the first n partials of a level at most. A graph that the workers can
    hold is searched by the kernel of the same name; of a larger one no task holds a subgraph.
    At the deadline, sub-queries with partials left get the status `timeout`.
    """
    (t, edges), clock, rounds = batch.core(), _Clock(limits.deadline), batch.rounds
    graph = on_workers(rounds, edges, t)
    if graph is not None:
        return _paths_in_tasks(batch, subs, graph, "certified", limits)
    done = rounds.save(subs.where("origin = goal").join(t.finals.where("a = 0"), "rx", "left_semi").select("sub", F.array("origin").alias("vertices"), F.array().cast("array<string>").alias("word")))
    front = subs.where("origin <> goal").select("sub", "rx", "banned", "goal", "hops_left", F.col("origin").alias("v"), F.lit(0).alias("a"), F.array("origin").alias("vertices"), F.array().cast("array<string>").alias("word"))
    hops, late = 0, None
    while limits.max_hops is None or hops < limits.max_hops:
        if clock.over():
            late = front.select("sub").distinct()
            break
        hops += 1
        nxt = step(front, edges, t.moves).where(~F.array_contains("banned", F.col("nv")) & ~F.array_contains("vertices", F.col("nv")))
        nxt = nxt.select("sub", "rx", "banned", "goal", (F.col("hops_left") - 1).alias("hops_left"), F.col("nv").alias("v"), F.col("na").alias("a"), F.array_append("vertices", F.col("nv")).alias("vertices"), F.array_append("word", F.col("label")).alias("word")).where("hops_left IS NULL OR hops_left >= 0")
        nxt = rounds.save(nxt.dropDuplicates(["sub", "vertices", "a"]) if limits.merge else nxt)
        done = done.unionByName(nxt.where("v = goal").join(t.finals, ["rx", "a"], "left_semi").select("sub", "vertices", "word"))
        going, seen = rounds.counted(nxt.where("v <> goal").withColumn("partial", F.monotonically_increasing_id()))
        if not seen["n"]:
            break
        # certificate: from (v, a) backwards to the goal, past the partial's own vertices; only its own end may be met
        away = F.filter("vertices", lambda x: x != F.col("v"))
        seeds = going.join(t.finals.select("rx", F.col("a").alias("fa")), "rx").select(F.col("partial").alias("sub"), "rx", F.array_union("banned", away).alias("banned"), F.col("goal").alias("v"), F.col("fa").alias("a"))
        live = closure(rounds, seeds, edges, t, forward=False, max_rounds=None if limits.max_hops is None else limits.max_hops - hops)
        live = live.select(F.col("sub").alias("partial"), "v", "a", "level")
        kept = going.join(live, ["partial", "v", "a"]).where("hops_left IS NULL OR level <= hops_left").drop("level")
        if limits.limit is not None:
            w = Window.partitionBy("sub").orderBy("vertices" if limits.merge else in_order())
            kept = kept.withColumn("r", (F.dense_rank() if limits.merge else F.row_number()).over(w)).where(F.col("r") <= limits.limit).drop("r")
        front, seen = rounds.counted(kept.select("sub", "rx", "banned", "goal", "hops_left", "v", "a", "vertices", "word"))
        if not seen["n"]:
            break
    out = _plain(done)
    if late is not None:
        out = out.unionByName(_plain(late.select("sub", F.lit(None).cast("array<bigint>").alias("vertices"), F.lit(None).cast("array<string>").alias("word"))).withColumn("status", F.lit("timeout")))
    return rounds.save(out)


def gated_paths(batch: Batch, subs: DataFrame, limits: Limits, most: int) -> DataFrame:
    """Kernels for sub-queries of at most `most` product edges, the certified frontier for the others; a limit keeps the same answers
    in both: the first ones in order."""
    t, own = batch.core()
    graph = on_workers(batch.rounds, own, t)
    if graph is not None:
        return _paths_in_tasks(batch, subs, graph, "block", limits, most)
    edges = batch.rounds.save(product_edges(batch.rounds, subs, own, t))
    large = batch.rounds.save(edges.groupBy("sub").agg(F.count("*").alias("n")).where(F.col("n") > most).select("sub"))
    found = core_paths(batch, subs.join(large, "sub", "left_anti"), "block", limits, edges.join(large, "sub", "left_anti"))
    if large.isEmpty():
        return found
    return found.unionByName(certified_paths(batch, subs.join(large, "sub", "left_semi"), limits))


def prepared(queries: DataFrame, graph: EdgeGraph, max_hops: int | None = None) -> tuple[Batch, DataFrame]:
    """The batch and its sub-queries, for searches of the same queries under the same hop cap by several methods."""
    batch = Batch.of(queries, graph)
    # a core may have the hops its prefix and suffix leave, so a limit counts answers only
    spent = F.size("pre_word") + F.size("suf_word")
    return batch, batch.subqueries().withColumn("hops_left", F.lit(max_hops).cast("int") - spent).where("hops_left IS NULL OR hops_left >= 0")


def known(method: str) -> None:
    if method not in (*METHODS, "auto", "conflict_static"):
        raise ValueError(f"unknown method {method!r}")


def search(queries: DataFrame, graph: EdgeGraph, method: str = "auto", limits: Limits | None = None, kernel_edges: int = KERNEL_EDGES, parts: tuple[Batch, DataFrame] | None = None) -> tuple[DataFrame, DataFrame]:
    """((query_id, vertices, word) without duplicates, (query_id, visits, held, status, seconds)).

    Under a limit these are the first paths in order (deviation: shortest ones). Expressions that are no union of sandwiches are
    listed by exhaustive search, whatever the method. status: done, limit, budget or timeout, whichever ended some part of the
    query; held: vertices and states that its kernels held at most. Queries with a null source or target, or on an empty
    graph, have no paths but the one without edges; rows that repeat a query_id are one query. parts: of `prepared`, if at hand.
    """
    limits = limits or Limits()
    known(method)
    batch, subs = parts or prepared(queries, graph, limits.max_hops)
    own = limits if batch.one_each else replace(limits, limit=None)
    if limits.merge:
        subs = batch.rounds.save(subs.dropDuplicates(["query_id", "rx", "pre", "suf"]))
    if method == "auto":
        found = gated_paths(batch, subs, own, kernel_edges)
    elif method == "certified":
        found = certified_paths(batch, subs, own)
    else:
        found = core_paths(batch, subs, method, own)
    whole = found.where("vertices IS NOT NULL").join(subs, "sub").select(
        "query_id",
        F.concat(F.slice("pre", 1, F.size("pre") - 1), "vertices", F.slice("suf", 2, F.size("suf"))).alias("vertices"),
        F.concat("pre_word", "word", "suf_word").alias("word"),
    )
    ends = found.join(subs.select("sub", "query_id"), "sub").groupBy("query_id").agg(*_ends())
    if batch.rest:
        others = simple_paths(queries.where(F.col("regex").isin(batch.rest)), graph, limits.max_hops, prune=True, deadline=limits.deadline, merge=limits.merge)
        whole = whole.unionByName(others.paths)
        if limits.deadline is not None and limits.max_hops is None:
            left = others.open.distinct().withColumn("left", F.lit("timeout"))
            ends = ends.join(left, "query_id", "full").select("query_id", "visits", "held", F.coalesce("left", "ended").alias("ended"), "seconds")
    if limits.merge:
        whole = whole.withColumn("word", F.transform("word", lambda x: F.lit(None).cast("string")))
    if limits.merge or not batch.apart:
        whole = whole.distinct()
    if limits.max_hops is not None:
        whole = whole.where(F.size("word") <= limits.max_hops)
    if limits.limit is not None:
        first = in_order() if method != "deviation" else F.struct(F.size("word"), in_order())
        w = Window.partitionBy("query_id").orderBy(first, "vertices")
        whole = whole.withColumn("r", F.row_number().over(w)).where(F.col("r") <= limits.limit).drop("r")
    counted = whole.groupBy("query_id").agg(F.count("*").alias("n"))
    return whole, _outcome(queries.select("query_id").distinct().join(ends, "query_id", "left").join(counted, "query_id", "left"), limits)


def _outcome(ends: DataFrame, limits: Limits) -> DataFrame:
    """(query_id, answers, visits, held, status, seconds), from (query_id, n, visits, held, ended, seconds) of every query."""
    status = F.when(F.col("n") >= F.lit(limits.limit), "limit").otherwise(F.coalesce(F.when(F.col("ended") != "limit", F.col("ended")), F.lit("done")))
    return ends.select("query_id", F.coalesce("n", F.lit(0).cast("long")).alias("answers"), "visits", "held", status.alias("status"), "seconds")


def _ends() -> list:
    """How the searches of a query went, of those of its sub-queries."""
    return [F.sum("visits").alias("visits"), F.max("held").alias("held"), F.max(F.when(F.col("status") != "done", F.col("status"))).alias("ended"), F.max("seconds").alias("seconds")]


def _counted_in_tasks(queries: DataFrame, batch: Batch, subs: DataFrame, method: str, limits: Limits) -> DataFrame | None:
    """As the second of `search`: answers are counted where they are found, so no path leaves its task. None where that needs the
    paths, as sub-queries may share them, or a larger graph."""
    if not batch.apart or dict(subs.dtypes)["query_id"] != "bigint":
        return None
    t, edges = batch.core()
    graph = on_workers(batch.rounds, edges, t)
    if graph is None:
        return None
    most = KERNEL_EDGES if method == "auto" else None
    if method == "auto":
        method = "block"
    if method == "block" and limits.max_hops is not None:
        method = "exhaustive"
    finals = {i: compile_dfa(s.core).finals for i, s in batch.sandwiches.items()}
    found = local_listing(graph, subs.withColumn("sub", F.col("query_id")), _CountInTask(method, "certified", finals, limits), _COUNTED, most)
    one = _without_edges(subs.withColumn("sub", F.col("query_id")), finals).withColumn("n", F.lit(1).cast("long")).select(found.columns)
    asked = _plain(queries.select(F.col("query_id").alias("sub"))).withColumn("n", F.lit(None).cast("long")).select(found.columns)
    n = F.nullif(F.when(F.sum("n") > F.lit(limits.limit), F.lit(limits.limit)).otherwise(F.sum("n")), F.lit(0)).cast("long").alias("n")
    ends = found.unionByName(one).unionByName(asked).groupBy(F.col("sub").alias("query_id")).agg(n, *_ends())
    return batch.rounds.save(_outcome(ends, limits))  # searched once, however often it is read


def as_rows(paths: DataFrame, identity: str = "edges") -> DataFrame:
    """(query_id, path, word, hops) with path `v0>v1>…`; by vertices, parallel edges give one path and no word."""
    path = F.array_join(F.transform("vertices", lambda v: v.cast("string")), ">").alias("path")
    hops = (F.size("vertices") - 1).cast("long").alias("hops")
    if identity == "vertices":
        return paths.select("query_id", path, hops).distinct()
    return paths.select("query_id", path, F.array_join("word", ".").alias("word"), hops)


def enumerate_paths(queries: DataFrame, graph: EdgeGraph, method: str = "auto", limit: int | None = 1000, max_hops: int | None = None, identity: str = "edges", budget: int | None = None, deadline: float | None = None) -> DataFrame:
    """All simple paths (or the first `limit` of each query) that spell a word of the query's expression."""
    return as_rows(search(queries, graph, method, Limits(limit, max_hops, budget, deadline, identity == "vertices"))[0], identity)


def enumeration_status(queries: DataFrame, graph: EdgeGraph, method: str = "auto", limit: int | None = 1000, max_hops: int | None = None, budget: int | None = None, deadline: float | None = None, parts: tuple[Batch, DataFrame] | None = None) -> DataFrame:
    """(query_id, answers, visits, held, status, seconds) of every query: what was found and what ended the search."""
    known(method)
    limits = Limits(limit, max_hops, budget, deadline)
    parts = parts or prepared(queries, graph, max_hops)
    counted = _counted_in_tasks(queries, *parts, method, limits)
    return search(queries, graph, method, limits, parts=parts)[1] if counted is None else counted


def witness(queries: DataFrame, graph: EdgeGraph, max_hops: int | None = None) -> DataFrame:
    """(query_id, path, word, hops): a shortest answer of each query that has one (of at most max_hops edges), the first in
    order of those.

    Every state of the closure keeps the first of the shortest ways to it. A shortest walk of a closed core is simple: a loop
    could be cut out, and the word left would still be in the language.
    """
    batch = Batch.of(queries, graph)
    if batch.rest:
        raise ValueError(f"{batch.rest[0]!r} is no union of sandwiches")
    t, rounds = batch.table("core"), batch.rounds
    subs = batch.subqueries()
    edges = graph.where(t.labels).edges
    way = lambda v, w: F.struct(F.arrays_zip(F.slice(v, 2, F.size(w)).alias("v"), w.alias("w")).alias("order"), v.alias("vertices"), w.alias("word")).alias("way")
    start = subs.select("sub", "rx", "banned", F.col("origin").alias("v"), F.lit(0).alias("a"), way(F.array("origin"), F.array().cast("array<string>")))
    front, seen = rounds.counted(start)
    every, hops = front, 0
    while seen["n"] and (max_hops is None or hops < max_hops):
        hops += 1
        nxt = step(front, edges, t.moves).where(~F.array_contains("banned", F.col("nv")))
        nxt = nxt.select("sub", "rx", "banned", F.col("nv").alias("v"), F.col("na").alias("a"), way(F.array_append("way.vertices", F.col("nv")), F.array_append("way.word", F.col("label"))))
        nxt = nxt.join(every.select("sub", "v", "a"), ["sub", "v", "a"], "left_anti")
        nxt = nxt.groupBy("sub", "rx", "v", "a").agg(F.first("banned").alias("banned"), F.min("way").alias("way"))
        front, seen = rounds.counted(nxt.select(every.columns))
        every = every.unionByName(front)
    hit = every.join(t.finals, ["rx", "a"], "left_semi").join(subs.select("sub", F.col("goal").alias("v"), "query_id", "pre", "pre_word", "suf", "suf_word"), ["sub", "v"])
    whole = hit.select(
        "query_id",
        F.concat(F.slice("pre", 1, F.size("pre") - 1), "way.vertices", F.slice("suf", 2, F.size("suf"))).alias("vertices"),
        F.concat("pre_word", "way.word", "suf_word").alias("word"),
    )
    best = whole.groupBy("query_id").agg(F.min(F.struct(F.size("word"), in_order(), "vertices", "word")).alias("x"))
    out = as_rows(best.select("query_id", "x.vertices", "x.word"))
    return out if max_hops is None else out.where(F.col("hops") <= max_hops)


def witness_hops(queries: DataFrame, graph: EdgeGraph, max_hops: int | None = None) -> DataFrame:
    """(query_id, hops): length of a shortest answer."""
    return witness(queries, graph, max_hops).select("query_id", "hops")
