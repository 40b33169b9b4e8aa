"""Closures and enumerations inside tasks, for graphs small enough to be sent to every worker.

A round of the relational engine is one Spark job, so a closure of many levels takes minutes however few states it has.
When the edges that an expression can use are LOCAL_EDGES at most, they are broadcast once and each task searches the
sub-queries it is dealt, all levels in one job. The states found are the same; larger graphs take the rounds.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Edges up to which a graph is sent to the workers (17 bytes an edge as sent, a few times that when a task indexes it).
LOCAL_EDGES = 1_000_000
#: Tasks of a listing for each core.
TASKS_A_CORE = 4
#: Rows of one Arrow batch that a search returns.
ROWS = 1 << 16

_index: dict[str, object] = {}


class Product:
    """Product states (v, a) of a graph and one automaton as numbers `place of v * states + a`, with their neighbours."""

    def __init__(self, vertices: np.ndarray, src: np.ndarray, label: np.ndarray, dst: np.ndarray, moves: list[tuple[int, int, int]]):
        self.vertices = vertices
        self.states = k = 1 + max((max(a, b) for a, _, b in moves), default=0)
        u, v, x = ([np.zeros(0, np.int64)] for _ in range(3))
        for a, name, b in moves:
            at = np.flatnonzero(label == name)
            u.append(src[at] * k + a)
            v.append(dst[at] * k + b)
            x.append(np.full(len(at), name, np.int64))
        self._u, self._v, self._x = (np.concatenate(y) for y in (u, v, x))
        self._ways: dict[bool, tuple[list, list, list]] = {}

    def ways(self, forward: bool = True) -> tuple[list, list, list]:
        """(bounds, neighbours, labels): those of state s stand from bounds[s] to bounds[s + 1], by vertex, label and state."""
        if forward not in self._ways:
            a, b = (self._u, self._v) if forward else (self._v, self._u)
            order = np.lexsort((b % self.states, self._x, b // self.states, a))
            bounds = np.searchsorted(a[order], np.arange(len(self.vertices) * self.states + 1))
            self._ways[forward] = bounds.tolist(), b[order].tolist(), self._x[order].tolist()
        return self._ways[forward]

    def place(self, v: int) -> int:
        i = int(np.searchsorted(self.vertices, v))
        return i if i < len(self.vertices) and self.vertices[i] == v else -1

    def places(self, vertices) -> set[int]:
        return {i for v in vertices or () if v is not None and (i := self.place(v)) >= 0}

    def levels(self, starts, banned: set[int], forward: bool = True, most: int | None = None, stop: int = -1) -> dict[int, int]:
        """State to level of all states reached past the banned places; the place `stop` is reached but not left."""
        bounds, near, _ = self.ways(forward)
        k, level, front, n = self.states, dict.fromkeys(starts, 0), list(starts), 0
        if not banned and stop < 0:
            while front and (most is None or n < most):
                n += 1
                new = []
                for s in front:
                    for t in near[bounds[s] : bounds[s + 1]]:
                        if t not in level:
                            level[t] = n
                            new.append(t)
                front = new
            return level
        while front and (most is None or n < most):
            n += 1
            new = []
            for s in front:
                if stop >= 0 and s // k == stop and n > 1:
                    continue
                for t in near[bounds[s] : bounds[s + 1]]:
                    if t not in level and not (banned and t // k in banned):
                        level[t] = n
                        new.append(t)
            front = new
        return level


@dataclass(frozen=True)
class Local:
    """A broadcast graph with the automata of a batch; workers index it once."""

    key: str
    data: object

    def product(self, rx: int) -> Product:
        found = _index.get((self.key, rx))
        if found is None:
            if len(_index) >= 8:  # a worker serves many closures one after another
                _index.clear()
            vertices, src, label, dst, moves, _ = self.data.value
            found = _index[self.key, rx] = Product(vertices, src, label, dst, moves.get(rx, []))
        return found

    @property
    def names(self) -> list[str]:
        return self.data.value[5]


def local_graph(edges: DataFrame, moves: dict[int, list[tuple[int, str, int]]], most: int | None = None):
    """The graph and the moves of each expression for the workers, or None if the edges are more than `most`."""
    most = LOCAL_EDGES if most is None else most
    table = edges.select("src", "label", "dst").where("src IS NOT NULL AND dst IS NOT NULL AND label IS NOT NULL").limit(most + 1).toArrow()
    if table.num_rows > most:
        return None
    names = sorted({x for m in moves.values() for _, x, _ in m})
    number = {x: i for i, x in enumerate(names)}
    src, dst = (table.column(c).to_numpy() for c in ("src", "dst"))
    coded = table.column("label").combine_chunks().dictionary_encode()
    coded = coded.combine_chunks() if isinstance(coded, pa.ChunkedArray) else coded
    to = np.array([number.get(x, -1) for x in coded.dictionary.to_pylist()] or [-1], np.int16)
    label = to[coded.indices.to_numpy(zero_copy_only=False)] if len(coded) else np.zeros(0, np.int16)
    # an edge that is given twice is one, and labels of no expression lie on no path
    order = np.lexsort((dst, label, src))
    src, label, dst = src[order], label[order], dst[order]
    fresh = label >= 0
    fresh[1:] &= (src[1:] != src[:-1]) | (label[1:] != label[:-1]) | (dst[1:] != dst[:-1])
    src, label, dst = src[fresh], label[fresh], dst[fresh]
    vertices = np.unique(np.concatenate((src, dst))) if len(src) else np.zeros(0, np.int64)
    places = [np.searchsorted(vertices, x).astype(np.int64) for x in (src, dst)]
    numbered = {rx: [(a, number[x], b) for a, x, b in m] for rx, m in moves.items()}
    sc = edges.sparkSession.sparkContext
    return Local(uuid.uuid4().hex, sc.broadcast((vertices, places[0], label, places[1], numbered, names)))


def dealt(rows: DataFrame, tasks: int | None = None) -> DataFrame:
    """Rows of one sub-query side by side, over more tasks than cores: searches differ in length."""
    sc = rows.sparkSession.sparkContext
    tasks = tasks or max(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), 4 * sc.defaultParallelism)
    return rows.repartition(tasks, "sub").sortWithinPartitions("sub")


def by_sub(batches, names: list[str]):
    """(rows of one sub) in turn, each row as a tuple of the named columns, sub first."""
    held = []
    for batch in batches:
        for row in zip(*(batch.column(n).to_pylist() for n in names), strict=True):
            if held and held[0][0] != row[0]:
                yield held
                held = []
            held.append(row)
    if held:
        yield held


def _closing(graph: Local, forward: bool, most: int | None, has_banned: bool):
    def run(batches):
        names = ["sub", "rx", "v", "a"] + (["banned"] if has_banned else [])
        out, n = [], 0

        def packed():
            subs, rxs, vs, as_, levels = (np.concatenate(x) for x in zip(*out, strict=True))
            return pa.record_batch([pa.array(subs), pa.array(rxs, pa.int32()), pa.array(vs), pa.array(as_, pa.int32()), pa.array(levels, pa.int32())], names=["sub", "rx", "v", "a", "level"])

        for rows in by_sub(batches, names):
            sub, rx = rows[0][:2]
            g = graph.product(rx)
            k, starts, away = g.states, [], []
            for r in rows:
                at = g.place(r[2]) if r[2] is not None else -1
                if at >= 0 and r[3] < k:
                    starts.append(at * k + r[3])
                elif r[2] is not None:
                    away.append((r[2], r[3]))  # a seed outside the graph reaches itself
            level = g.levels(dict.fromkeys(starts), g.places(rows[0][4]) if has_banned else set(), forward, most)
            s, lv = np.fromiter(level.keys(), np.int64, len(level)), np.fromiter(level.values(), np.int64, len(level))
            v, a = (g.vertices[s // k] if len(s) else s), s % k
            if away:
                away = sorted(set(away))
                v, a, lv = np.concatenate((v, [x for x, _ in away])), np.concatenate((a, [y for _, y in away])), np.concatenate((lv, np.zeros(len(away), np.int64)))
            out.append((np.full(len(v), sub, np.int64), np.full(len(v), rx, np.int64), v.astype(np.int64), a, lv))
            n += len(v)
            if n >= ROWS:
                yield packed()
                out, n = [], 0
        if n:
            yield packed()

    return run


def local_closure(graph: Local, seeds: DataFrame, forward: bool, most: int | None) -> DataFrame:
    """(sub, rx, v, a, level) as engine.closure."""
    has_banned = "banned" in seeds.columns
    return dealt(seeds).mapInArrow(_closing(graph, forward, most, has_banned), "sub long, rx int, v long, a int, level int")


@dataclass(frozen=True)
class Way:
    """A sub-query, or a part of it: the paths that begin with the vertices `passed` by the labels `said` and go on from origin, in
    one of the automaton's states."""

    sub: int
    rx: int
    origin: int
    goal: int
    banned: list
    hops: int | None
    passed: list
    said: list
    states: list


WAY = ("sub", "rx", "origin", "goal", "banned", "hops_left", "passed", "said", "states")


def _listing(graph: Local, search, most: int | None):
    """search(way, adj, origin, goal, hops, large, vertices, names) gives the Arrow batches of one way, in places; large: over `most`
    product edges."""

    def run(batches):
        for way in (Way(*row) for x in batches for row in zip(*(x.column(n).to_pylist() for n in WAY), strict=True)):
            if way.origin is None or way.goal is None or way.origin == way.goal:
                continue
            g, hops = graph.product(way.rx), way.hops
            k, a, b = g.states, g.place(way.origin), g.place(way.goal)
            if a < 0 or b < 0:
                continue
            out = g.places([*(way.banned or ()), *way.passed])
            # the goal is never left, and ways to the origin or back from the goal lie on no simple path
            ahead = g.levels([a * k + x for x in way.states], out, True, hops, b)
            back = g.levels([b * k + f for f in search.finals[way.rx]], out, False, hops, a)
            live = {s for s, n in ahead.items() if s in back and (hops is None or n + back[s] <= hops)}
            if not any(a * k + x in live for x in way.states):
                continue
            bounds, near, label = g.ways()
            adj, n = {}, 0
            for s in live:
                if s // k == b:
                    continue
                nxt = [(label[i], near[i] // k, near[i] % k) for i in range(bounds[s], bounds[s + 1]) if near[i] in live]
                if nxt:
                    adj[s // k, s % k] = nxt
                    n += len(nxt)
            yield from search(way, adj, a, b, hops, most is not None and n > most, g.vertices, graph.names)

    return run


def local_listing(graph: Local, subs: DataFrame, search, schema: str, most: int | None) -> DataFrame:
    """Paths of all sub-queries whose ends differ: each task searches those it is dealt. A sub-query is one row and most are short,
    so many tasks would cost more than they search; rows are dealt in turn, so that each task has as many. Rows that begin a path
    have passed, said and states beside the columns of a sub-query."""
    tasks = TASKS_A_CORE * subs.sparkSession.sparkContext.defaultParallelism
    if "passed" not in subs.columns:
        none = F.array()
        subs = subs.withColumns({"passed": none.cast("array<bigint>"), "said": none.cast("array<string>"), "states": F.array(F.lit(0))})
    return subs.select(*WAY).repartition(tasks).mapInArrow(_listing(graph, search, most), schema)
