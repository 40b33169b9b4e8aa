"""Batches of path queries: automata tables, one relational step, binding of bounded parts, visit-once reach."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rxpath.plans.automaton import compile_dfa
from rxpath.plans.regex import longest_word, parse_regex, reverse, word_length
from rxpath.plans.sandwich import Sandwich, plan
from rxpath.scratch import Rounds
from rxpath.sources.graph import EdgeGraph

from .local import Local, local_closure, local_graph

#: A batch holds so many different expressions at most: their automata are broadcast.
MOST_EXPRESSIONS = 10_000
#: A frontier of so many rows at most is broadcast; a row is a few numbers and the vertices that a prefix and suffix keep out.
BROADCAST_ROWS = 50_000
#: Rounds whose states are written together, so that later rounds read few tables.
FOLD = 32


@dataclass(frozen=True)
class Tables:
    """Automata of a set of expressions: moves (rx, a, label, b) and finals (rx, a); state 0 starts."""

    moves: DataFrame
    finals: DataFrame
    labels: frozenset[str]
    rows: dict[int, list[tuple[int, str, int]]]


def tables(spark, expressions: dict[int, object]) -> Tables:
    moves, finals, own = [], [], {}
    for rx, e in expressions.items():
        dfa = compile_dfa(e)
        own[rx] = list(dfa.moves)
        moves += [(rx, a, x, b) for a, x, b in dfa.moves]
        finals += [(rx, a) for a in dfa.finals]
    return Tables(
        F.broadcast(spark.createDataFrame(moves, "rx int, a int, label string, b int")),
        F.broadcast(spark.createDataFrame(finals, "rx int, a int")),
        frozenset(m[2] for m in moves),
        own,
    )


def expressions_of(queries: DataFrame) -> list[str]:
    found = [r.regex for r in queries.select("regex").distinct().limit(MOST_EXPRESSIONS + 1).collect()]
    if len(found) > MOST_EXPRESSIONS:
        raise ValueError(f"more than {MOST_EXPRESSIONS} different expressions in one batch")
    return sorted(found)


def numbered(queries: DataFrame, numbers: list[tuple[str, int]]) -> DataFrame:
    if len(numbers) == 1:  # most batches: no table is needed
        return queries.where(F.col("regex") == numbers[0][0]).withColumn("rx", F.lit(numbers[0][1]))
    rx = queries.sparkSession.createDataFrame(numbers, "regex string, rx int")
    return queries.join(F.broadcast(rx), "regex")


def step(frontier: DataFrame, edges: DataFrame, moves: DataFrame, forward: bool = True, rows: int | None = None) -> DataFrame:
    """Successors (predecessors) of (…, rx, v, a): adds label, nv, na. The automaton goes first, so edges join on vertex and label.

    rows: how many the frontier has, if known; a small one is broadcast, so the edges are read where they lie.
    """
    here, there, tail, head = ("a", "b", "src", "dst") if forward else ("b", "a", "dst", "src")
    m = moves.select(F.col("rx").alias("m_rx"), F.col(here).alias("m_here"), F.col("label").alias("m_label"), F.col(there).alias("na"))
    e = edges.select(F.col(tail).alias("e_v"), "label", F.col(head).alias("nv"))
    wanted = frontier.join(F.broadcast(m), (F.col("rx") == F.col("m_rx")) & (F.col("a") == F.col("m_here")))
    if rows is not None and rows <= BROADCAST_ROWS:
        wanted = F.broadcast(wanted)
    return wanted.join(e, (F.col("v") == F.col("e_v")) & (F.col("m_label") == F.col("label"))).drop("m_rx", "m_here", "m_label", "e_v")


def _carried(df: DataFrame) -> list[str]:
    """Columns of a sub-query that its states carry; without vertices to keep out there is no `banned`."""
    return ["sub", "rx", "banned"] if "banned" in df.columns else ["sub", "rx"]


class Visited:
    """The states of one side: the tables of its rounds, read as one; those of FOLD rounds are written together."""

    def __init__(self, rounds: Rounds, first: DataFrame):
        self.rounds, self.schema, self.paths = rounds, first.schema, [rounds.path()]

    def add(self) -> None:
        """Takes in the table saved last."""
        self.paths.append(self.rounds.path())
        if len(self.paths) > FOLD:
            self.rounds.save(self.all())
            self.paths = [self.rounds.path()]

    def all(self) -> DataFrame:
        return self.rounds.spark.read.schema(self.schema).parquet(*self.paths)


def _entered(front: DataFrame, edges: DataFrame, t: Tables, forward: bool, rows: int, mine: Visited, other: Visited | None = None, solved: DataFrame | None = None) -> DataFrame:
    """The product states next to a frontier that its side has not seen, each once; met: the other side has seen it.

    Successors and the states of both sides meet in one aggregation, so a round shuffles once.
    """
    carry = _carried(front)
    new = step(front, edges, t.moves, forward, rows)
    if "banned" in carry:
        new = new.where(~F.array_contains("banned", F.col("nv")))
    if solved is not None:
        new = new.join(solved, "sub", "left_anti")
    parts = [new.select(*carry, F.col("nv").alias("v"), F.col("na").alias("a"), F.lit(0).alias("by"))]
    parts += [x.all().select(*(F.col("sub") if c == "sub" else F.lit(None).cast(front.schema[c].dataType).alias(c) for c in carry), "v", "a", F.lit(i).alias("by")) for i, x in ((1, mine), (2, other)) if x is not None]
    rows_in = parts[0]
    for x in parts[1:]:
        rows_in = rows_in.unionByName(x)
    by = lambda i: F.bool_or(F.col("by") == i)
    kept = [F.max("rx").alias("rx"), *([F.first("banned", ignorenulls=True).alias("banned")] if "banned" in carry else [])]
    found = rows_in.groupBy("sub", "v", "a").agg(*kept, by(0).alias("new"), by(1).alias("old"), by(2).alias("met"))
    return found.where("new AND NOT old").select(*carry, "v", "a", "met")


def on_workers(rounds: Rounds, edges: DataFrame, t: Tables) -> Local | None:
    """The graph of these edges for searches inside tasks, None if it is too large; asked once for each pair of edges and tables."""
    held = rounds.graphs
    if not held or held[0] is not edges or held[1] is not t:
        held = rounds.graphs = (edges, t, local_graph(edges, t.rows))
    return held[2]


def closure(rounds: Rounds, seeds: DataFrame, edges: DataFrame, t: Tables, forward: bool = True, max_rounds: int | None = None) -> DataFrame:
    """(sub, rx, v, a, level): every product state reached from the seeds, each once: in one job if the edges fit a worker, else
    a round is one job."""
    graph = on_workers(rounds, edges, t)
    if graph is not None:
        return local_closure(graph, seeds, forward, max_rounds)
    carry = _carried(seeds)
    front, seen = rounds.counted(seeds.select(*carry, "v", "a").distinct().withColumn("level", F.lit(0)))
    visited, level = Visited(rounds, front), 0
    while seen["n"] and (max_rounds is None or level < max_rounds):
        level += 1
        new = _entered(front, edges, t, forward, seen["n"], visited)
        front, seen = rounds.counted(new.select(*carry, "v", "a").withColumn("level", F.lit(level)))
        visited.add()
    return visited.all().drop("banned")


SCHEDULES = ("smaller", "alternate")


def reach_core(rounds: Rounds, subs: DataFrame, edges: DataFrame, t: Tables, side: str = "both", schedule: str = "smaller") -> DataFrame:
    """(sub) of the sub-queries (sub, rx, origin, goal, banned) whose closed core joins origin to goal.

    For a closed language a walk is enough, so every product state is visited once on each side. The side with the smaller
    frontier goes first, or by schedule "alternate" the sides take turns; sub-queries solved leave. A round is one job:
    it finds the new states, marks those the other side knows, and counts both.
    """
    if schedule not in SCHEDULES:
        raise ValueError(f"schedule must be one of {SCHEDULES}")
    carry = _carried(subs)
    front_b, n_b = rounds.counted(subs.join(t.finals, "rx").select(*carry, F.col("goal").alias("v"), "a", F.lit(False).alias("met")))
    b = Visited(rounds, front_b)
    start = subs.select(*carry, F.col("origin").alias("v"), F.lit(0).alias("a"))
    known = front_b.select("sub", "v", "a").withColumn("_met", F.lit(True))
    front_f, n_f = rounds.counted(start.join(known, ["sub", "v", "a"], "left").select(*carry, "v", "a", F.coalesce("_met", F.lit(False)).alias("met")), hit=F.col("met"))
    f = Visited(rounds, front_f)
    solved = front_f.where("met").select("sub")
    any_solved, n_f, n_b, forward = n_f["hit"] > 0, n_f["n"], n_b["n"], False
    while n_f and n_b:
        forward = side == "fwd" or (side == "both" and (not forward if schedule == "alternate" else n_f <= n_b))
        front, mine, other, n = (front_f, f, b, n_f) if forward else (front_b, b, f, n_b)
        new = _entered(front.drop("met"), edges, t, forward, n, mine, other, solved if any_solved else None)
        new, seen = rounds.counted(new, hit=F.col("met"))
        mine.add()
        if seen["hit"]:
            solved, any_solved = solved.union(new.where("met").select("sub")), True
        if forward:
            front_f, n_f = new, seen["n"]
        else:
            front_b, n_b = new, seen["n"]
    return solved.distinct()


def bind(queries: DataFrame, edges: DataFrame, t: Tables, steps: int, at: str, forward: bool) -> DataFrame:
    """(…, path, word): simple paths from `at` that spell a word of the bounded expression rx; read in travel order."""
    front = queries.select("*", F.array(at).alias("path"), F.array().cast("array<string>").alias("word"), F.col(at).alias("v"), F.lit(0).alias("a"))
    out = front.join(t.finals, ["rx", "a"], "left_semi")
    for _ in range(steps):
        nxt = step(front, edges, t.moves, True).where(~F.array_contains("path", F.col("nv")))
        front = nxt.select(*queries.columns, F.array_append("path", F.col("nv")).alias("path"), F.array_append("word", F.col("label")).alias("word"), F.col("nv").alias("v"), F.col("na").alias("a"))
        out = out.unionByName(front.join(t.finals, ["rx", "a"], "left_semi").select(out.columns))
    if not forward:
        out = out.withColumns({"path": F.reverse("path"), "word": F.reverse("word")})
    return out.drop("v", "a")


@dataclass
class Batch:
    """A query batch split into sandwiches; rest: queries that only exhaustive search can answer."""

    rounds: Rounds
    graph: EdgeGraph
    queries: DataFrame
    sandwiches: dict[int, Sandwich]
    rest: list[str]
    one_each: bool  # every expression is one sandwich, or searched whole
    _core: tuple[Tables, DataFrame] | None = None
    _apart: bool | None = None

    @classmethod
    def of(cls, queries: DataFrame, graph: EdgeGraph) -> Batch:
        sandwiches, numbers, rest = {}, [], []
        for text in expressions_of(queries):
            parts = plan(parse_regex(text))
            if parts is None:
                rest.append(text)
            for s in parts or ():
                numbers.append((text, len(sandwiches)))
                sandwiches[len(sandwiches)] = s
        return cls(Rounds(queries.sparkSession), graph, numbered(queries, numbers), sandwiches, rest, len(dict(numbers)) == len(numbers))

    def table(self, part: str, backward: bool = False) -> Tables:
        pick = lambda s: reverse(getattr(s, part)) if backward else getattr(s, part)
        return tables(self.queries.sparkSession, {i: pick(s) for i, s in self.sandwiches.items()})

    def core(self) -> tuple[Tables, DataFrame]:
        """The automata of the cores and the edges under their labels: the same at each call, so one graph is sent to the workers."""
        if self._core is None:
            t = self.table("core")
            self._core = t, self.graph.where(t.labels).edges
        return self._core

    @property
    def bounded_parts(self) -> bool:
        return self.steps("pre") + self.steps("suf") > 0

    @property
    def apart(self) -> bool:
        """Whether no two sub-queries of a query can share a path: a query has one sandwich, whose prefixes have one length, and its
        suffixes too."""
        if self._apart is None:
            known = self.one_each and not self.rest and None not in (word_length(x) for s in self.sandwiches.values() for x in (s.pre, s.suf))
            if known and len(self.sandwiches) > 1:  # rows that repeat a query_id may differ in their expression
                known = self.queries.groupBy("query_id").agg(F.min("rx").alias("a"), F.max("rx").alias("b")).where("a < b").isEmpty()
            self._apart = known
        return self._apart

    def steps(self, part: str) -> int:
        return max((longest_word(getattr(s, part)) for s in self.sandwiches.values()), default=0)

    def subqueries(self) -> DataFrame:
        """(sub, query_id, rx, pre, pre_word, suf, suf_word, origin, goal, banned): bound prefixes times suffixes that stay simple."""
        nullable = [i for i, s in self.sandwiches.items() if 0 in compile_dfa(s.core).finals]
        base = self.queries.select("query_id", "rx", "source", "target").distinct()
        if not self.bounded_parts:  # nothing to bind: a query is its own sub-query
            end = lambda at, part: (F.array(at).alias(part), F.array().cast("array<string>").alias(f"{part}_word"))
            whole = base.dropna().where((F.col("source") != F.col("target")) | F.col("rx").isin(nullable)).select(
                "*", *end("source", "pre"), F.col("source").alias("origin"), *end("target", "suf"), F.col("target").alias("goal")
            )
            return self.rounds.save(whole.select(F.monotonically_increasing_id().alias("sub"), "*", F.array().cast("array<bigint>").alias("banned")))
        pre_t, suf_t = self.table("pre"), self.table("suf", backward=True)
        pre = bind(base, self.graph.where(pre_t.labels).edges, pre_t, self.steps("pre"), "source", True)
        suf = bind(base, self.graph.reverse().where(suf_t.labels).edges, suf_t, self.steps("suf"), "target", False)
        pre = pre.select(*base.columns, F.col("path").alias("pre"), F.col("word").alias("pre_word"), F.element_at("path", -1).alias("origin"))
        suf = suf.select(*base.columns, F.col("path").alias("suf"), F.col("word").alias("suf_word"), F.element_at("path", 1).alias("goal"))
        common = F.array_intersect("pre", "suf")
        fine = F.when(F.col("origin") == F.col("goal"), F.col("rx").isin(nullable) & (F.size(common) == 1)).otherwise(F.size(common) == 0)
        pairs = pre.join(suf, base.columns).where(fine)
        banned = F.array_except(F.array_union("pre", "suf"), F.array("origin", "goal"))
        return self.rounds.save(pairs.select(F.monotonically_increasing_id().alias("sub"), "*", banned.alias("banned")))


def reach(queries: DataFrame, graph: EdgeGraph, side: str = "both", max_hops: int = 6, schedule: str = "smaller") -> DataFrame:
    """(query_id, reachable) of (query_id, regex, source, target). Expressions beyond the sandwich class are searched
    exhaustively up to max_hops; there, a path longer than that leaves `reachable` null, not false.

    Queries with a null source or target are false; rows that repeat a query_id are one query, true if any of them is; edges
    with a null end or label lie on no path; an empty batch gives no rows, an empty graph only paths without edges; extra
    columns are not read.
    """
    batch = Batch.of(queries, graph)
    subs = batch.subqueries()
    core = batch.table("core")
    solved = reach_core(batch.rounds, subs if batch.bounded_parts else subs.drop("banned"), graph.where(core.labels).edges, core, side, schedule)
    yes = subs.join(solved, "sub", "left_semi").select("query_id")
    known = batch.queries.select("query_id").distinct()
    out = known.join(yes.distinct().withColumn("reachable", F.lit(True)), "query_id", "left").select("query_id", F.coalesce("reachable", F.lit(False)).alias("reachable"))
    if batch.rest:
        out = out.unionByName(searched(queries.where(F.col("regex").isin(batch.rest)), graph, max_hops))
    return out


def searched(queries: DataFrame, graph: EdgeGraph, max_hops: int) -> DataFrame:
    """(query_id, reachable) by exhaustive search up to max_hops; null where a longer path may exist."""
    from .paths import simple_paths

    found = simple_paths(queries, graph, max_hops)
    hit = found.paths.select("query_id").distinct().withColumn("hit", F.lit(True))
    cut = found.open.select("query_id").distinct().withColumn("cut", F.lit(True))
    return (
        queries.select("query_id").join(hit, "query_id", "left").join(cut, "query_id", "left")
        .select("query_id", F.when(F.col("hit"), True).when(F.col("cut"), F.lit(None)).otherwise(False).alias("reachable"))
    )


def candidates(queries: DataFrame, graph: EdgeGraph, both_sides: bool = False) -> DataFrame:
    """(query_id, v, a): product states of a closed expression that can still reach the target."""
    texts = expressions_of(queries)
    t = tables(queries.sparkSession, {i: parse_regex(x) for i, x in enumerate(texts)})
    q = numbered(queries, [(x, i) for i, x in enumerate(texts)])
    rounds, edges = Rounds(queries.sparkSession), graph.where(t.labels).edges
    back = closure(rounds, q.join(t.finals, "rx").select(F.col("query_id").alias("sub"), "rx", F.col("target").alias("v"), "a"), edges, t, forward=False)
    if both_sides:
        ahead = closure(rounds, q.select(F.col("query_id").alias("sub"), "rx", F.col("source").alias("v"), F.lit(0).alias("a")), edges, t)
        back = back.join(ahead.select("sub", "v", "a"), ["sub", "v", "a"], "left_semi")
    return back.select(F.col("sub").alias("query_id"), "v", F.col("a").cast("long").alias("a"))
