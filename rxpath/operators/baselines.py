"""The methods compared with: half-path joins, sampled walks, prior pair evaluation, label sets, plain walks.

Each query_id stands once in a batch here; queries with a null source or target are false.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rxpath.plans.automaton import compile_dfa
from rxpath.plans.regex import label_set_star, labels_of, parse_regex
from rxpath.plans.sandwich import closed
from rxpath.scratch import Rounds
from rxpath.sources.graph import EdgeGraph

from .engine import closure, expressions_of, numbered, step, tables


def _prepared(queries: DataFrame):
    texts = expressions_of(queries)
    t = tables(queries.sparkSession, {i: parse_regex(x) for i, x in enumerate(texts)})
    return t, numbered(queries, [(x, i) for i, x in enumerate(texts)])


def half_paths(queries: DataFrame, graph: EdgeGraph, max_hops: int | None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """((query_id, rx, v, a, path, n) from the sources, the same from the targets, (query_id) still open at max_hops).

    A path of n edges is the join of a forward half of ceil(n/2) and a backward half of floor(n/2). The sides grow in
    turn; when one has no half of some length, no path is longer. A query is open when two disjoint halves of full
    length are left, which a longer path would need.
    """
    t, q = _prepared(queries)
    rounds, edges = Rounds(queries.sparkSession), graph.where(t.labels).edges
    half = lambda x: rounds.save(x.withColumns({"path": F.array("v"), "n": F.lit(0)}))
    fronts = [half(q.select("query_id", "rx", F.col("source").alias("v"), F.lit(0).alias("a"))), half(q.join(t.finals, "rx").select("query_id", "rx", F.col("target").alias("v"), "a"))]
    every = list(fronts)
    hops = 0
    while max_hops is None or hops < max_hops:
        side = hops % 2
        hops += 1
        nxt = step(fronts[side], edges, t.moves, side == 0).where(~F.array_contains("path", F.col("nv")))
        fronts[side] = rounds.save(nxt.select("query_id", "rx", F.col("nv").alias("v"), F.col("na").alias("a"), F.array_append("path", F.col("nv")).alias("path"), F.lit((hops + 1) // 2).alias("n")))
        every[side] = every[side].unionByName(fronts[side])
        if fronts[side].isEmpty():
            break
    other = fronts[1].select(F.col("query_id").alias("other_id"), F.col("path").alias("back"))
    left = fronts[0].join(other, (F.col("query_id") == F.col("other_id")) & ~F.arrays_overlap("path", "back"), "left_semi")
    return every[0], every[1], left.select("query_id").distinct()


def path_pair_reach(queries: DataFrame, graph: EdgeGraph, max_hops: int | None = None) -> DataFrame:
    """(query_id, reachable): whole simple half-paths from both ends, joined where state and vertex meet; any expression.

    Paths of at most max_hops edges are all found, all paths without it; a longer path leaves `reachable` null, not false.
    """
    ahead, behind, left = half_paths(queries, graph, max_hops)
    other = behind.select("query_id", "v", "a", F.col("path").alias("back"), F.col("n").alias("m"))
    met = ahead.join(other, ["query_id", "v", "a"]).where("n - m BETWEEN 0 AND 1 AND size(array_intersect(path, back)) = 1")
    hit = met.select("query_id").distinct().withColumn("hit", F.lit(True))
    cut = left.withColumn("cut", F.lit(True))
    return (
        queries.select("query_id").distinct().join(hit, "query_id", "left").join(cut, "query_id", "left")
        .select("query_id", F.when(F.col("hit"), True).when(F.col("cut"), F.lit(None)).otherwise(False).alias("reachable"))
    )


def sampled_reach(queries: DataFrame, graph: EdgeGraph, num_walks: int = 16, walk_length: int = 8, seed: int = 1) -> DataFrame:
    """(query_id, reachable): random simple half-walks of both sides that meet. Never a false TRUE; may miss. Seeded, so repeatable."""
    t, q = _prepared(queries)
    rounds, edges = Rounds(queries.sparkSession), graph.where(t.labels).edges
    walks = F.explode(F.sequence(F.lit(1), F.lit(num_walks))).alias("walk")
    f = q.select("query_id", "rx", F.col("source").alias("v"), F.lit(0).alias("a"), walks)
    b = q.join(t.finals, "rx").select("query_id", "rx", F.col("target").alias("v"), "a", walks)
    sides = []
    for front, forward in ((f, True), (b, False)):
        front = rounds.save(front.withColumn("path", F.array("v")).withColumn("start", F.col("a")))
        every = front
        for i in range(walk_length):
            nxt = step(front, edges, t.moves, forward).where(~F.array_contains("path", F.col("nv")))
            luck = F.struct(F.xxhash64(F.lit(seed), F.lit(i), "walk", "query_id", "v", "label", "nv", "na"), "nv", "na")
            one = nxt.groupBy("query_id", "rx", "walk", "start").agg(F.min_by(F.struct("nv", "na", "path"), luck).alias("x"))
            front = rounds.save(one.select("query_id", "rx", F.col("x.nv").alias("v"), F.col("x.na").alias("a"), "walk", F.array_append("x.path", F.col("x.nv")).alias("path"), "start"))
            if front.isEmpty():
                break
            every = every.unionByName(front)
        sides.append(every)
    other = sides[1].select("query_id", "v", "a", F.col("path").alias("back"))
    hit = sides[0].join(other, ["query_id", "v", "a"]).where("size(array_intersect(path, back)) = 1").select("query_id").distinct().withColumn("hit", F.lit(True))
    return q.select("query_id").distinct().join(hit, "query_id", "left").select("query_id", F.coalesce("hit", F.lit(False)).alias("reachable"))


def approx_diameter(graph: EdgeGraph, samples: int = 4, seed: str = "d") -> int:
    """The largest breadth-first level from a few sampled vertices: the walk length of the sampled method."""
    g = graph.edges.select("src", F.lit("x").alias("label"), "dst").distinct()
    v = graph.vertices().orderBy(F.md5(F.concat(F.lit(seed), F.col("v").cast("string"))), "v").limit(samples)
    t = tables(g.sparkSession, {0: parse_regex("x*")})
    seeds = v.select(F.col("v").alias("sub"), F.lit(0).alias("rx"), "v", F.lit(0).alias("a"))
    return closure(Rounds(g.sparkSession), seeds, g, t).agg(F.max("level")).first()[0] or 0


def _forward(queries: DataFrame, graph: EdgeGraph, max_hops: int | None = None):
    """(the queries, (query_id, level) of states that end in their targets); queries of one expression and source share a closure."""
    t, q = _prepared(queries)
    rounds = Rounds(queries.sparkSession)
    starts = rounds.save(q.select("rx", "source").distinct().withColumn("sub", F.monotonically_increasing_id()))
    seeds = starts.select("sub", "rx", F.col("source").alias("v"), F.lit(0).alias("a"))
    seen = closure(rounds, seeds, graph.where(t.labels).edges, t, max_rounds=max_hops)
    ends = q.join(starts, ["rx", "source"]).select("query_id", "sub", F.col("target").alias("v"))
    hit = seen.join(t.finals, ["rx", "a"], "left_semi").join(ends, ["sub", "v"]).select("query_id", "level")
    return q, hit


def walk_reach(queries: DataFrame, graph: EdgeGraph) -> DataFrame:
    """(query_id, reachable) under walk semantics: vertices may repeat."""
    q, hit = _forward(queries, graph)
    got = hit.select("query_id").distinct().withColumn("hit", F.lit(True))
    return q.select("query_id").distinct().join(got, "query_id", "left").select("query_id", F.coalesce("hit", F.lit(False)).alias("reachable"))


def shortest_regular_path(queries: DataFrame, graph: EdgeGraph, max_hops: int | None = None) -> DataFrame:
    """(query_id, hops) of a shortest walk of each query that has one (of at most max_hops edges)."""
    _, hit = _forward(queries, graph, max_hops)
    return hit.groupBy("query_id").agg(F.min("level").cast("long").alias("hops"))


def label_set_reach(queries: DataFrame, graph: EdgeGraph) -> DataFrame:
    """(query_id, reachable) for label-set stars only: filter the labels, then plain closure."""
    for text in expressions_of(queries):
        if not label_set_star(parse_regex(text)):
            raise ValueError(f"{text!r} is not a star of a label set")
    return walk_reach(queries, graph)


def pairs_baseline(graph: EdgeGraph, regex: str, sources: DataFrame | None = None, max_hops: int = 6) -> DataFrame:
    """(src, dst): product closure from every source for closed expressions, exhaustive simple paths for others."""
    rx, spark = parse_regex(regex), graph.edges.sparkSession
    v = sources or graph.vertices()
    if closed(rx):
        t = tables(spark, {0: rx})
        seeds = v.select(F.col("v").alias("sub"), F.lit(0).alias("rx"), "v", F.lit(0).alias("a")).distinct()
        seen = closure(Rounds(spark), seeds, graph.where(labels_of(rx)).edges, t)
        found = seen.join(t.finals, ["rx", "a"], "left_semi").select(F.col("sub").alias("src"), F.col("v").alias("dst"))
        return found if len(compile_dfa(rx).finals) == 1 else found.distinct()  # the states of a source are distinct
    t, rounds = tables(spark, {0: rx}), Rounds(spark)
    edges = graph.where(labels_of(rx)).edges
    front = rounds.save(v.select("v", F.lit(0).alias("rx"), F.lit(0).alias("a"), F.array("v").alias("path")))
    every = front
    for _ in range(max_hops):
        nxt = step(front, edges, t.moves).where(~F.array_contains("path", F.col("nv")))
        front = rounds.save(nxt.select(F.col("nv").alias("v"), "rx", F.col("na").alias("a"), F.array_append("path", F.col("nv")).alias("path")))
        if front.isEmpty():
            break
        every = every.unionByName(front)
    return every.join(t.finals, ["rx", "a"], "left_semi").select(F.element_at("path", 1).alias("src"), F.col("v").alias("dst")).distinct()

