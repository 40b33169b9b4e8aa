"""Cost and accuracy measures of the methods on a query batch."""

from __future__ import annotations

import time

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rxpath.operators import baselines, engine, paths
from rxpath.operators.pairs import pairs
from rxpath.scratch import Rounds
from rxpath.sources.graph import EdgeGraph
from rxpath.workload import pair_queries

MEASURE = "family string, method string, metric string, value double"


def table(spark, rows: list[tuple]) -> DataFrame:
    """The rows of a measure, without a job that reads them back from Python."""
    columns = [pa.array(x, k) for x, k in zip(zip(*rows, strict=True), (pa.string(), pa.string(), pa.string(), pa.float64()), strict=True)]
    return spark.createDataFrame(pa.table(columns, names=["family", "method", "metric", "value"]), MEASURE)


def timed(make) -> tuple[list, float]:
    began = time.perf_counter()
    rows = make().collect()  # a bounded batch of answers
    return rows, time.perf_counter() - began


#: The methods of a reach comparison; each answers (query_id, reachable) of a batch.
REACH_METHODS = {
    "visit_once": lambda q, g, cap: engine.reach(q, g),
    "path_pair": lambda q, g, cap: baselines.path_pair_reach(q, g, cap),
    "sampled": lambda q, g, cap: baselines.sampled_reach(q, g, 8, max(1, cap // 2)),
}


def reach_measures(graph: EdgeGraph, queries: DataFrame, family: str, max_hops: int = 6, methods=tuple(REACH_METHODS)) -> DataFrame:
    """On queries with their exact answer (expected): seconds a query of each method, TRUE and FALSE queries apart, ratios to
    visit-once, recall and precision, and how many answers a cap left open. A batch's mean is not the latency of one query.

    A method that fails gets the metric `failed` 1 in place of its time.
    """
    rows, took = [], {}
    for side, expected in (("TQ", True), ("FQ", False)):
        batch = Rounds(graph.edges.sparkSession).save(queries.where(F.col("expected") == expected).drop("expected"))
        n = batch.count()
        rows.append((family, "batch", f"queries_{side}", float(n)))
        if not n:
            continue
        for m in methods:
            try:
                got, seconds = timed(lambda m=m, batch=batch: REACH_METHODS[m](batch, graph, max_hops))
            except Exception:  # noqa: BLE001  out of memory or space is a result of the comparison
                rows.append((family, m, f"failed_{side}", 1.0))
                continue
            took[m, side] = seconds
            rows.append((family, m, f"seconds_per_query_{side}", seconds / n))
            yes, open_ = sum(r.reachable is True for r in got), sum(r.reachable is None for r in got)
            rows.append((family, m, "recall" if expected else "false_positives", yes / n))
            rows.append((family, m, f"open_at_cap_{side}", float(open_)))
            if m != "visit_once" and ("visit_once", side) in took:
                rows.append((family, m, f"times_visit_once_{side}", seconds / took["visit_once", side]))
    return graph.edges.sparkSession.createDataFrame(rows, MEASURE)


def enumeration_measures(graph: EdgeGraph, queries: DataFrame, family: str, limit: int | None = 1000, methods=("exhaustive", "conflict", "block", "deviation"), budget: int | None = None, deadline: float | None = None) -> DataFrame:
    """Of each enumeration method on the same batch: answers, states entered, the seconds its kernels searched until the limit
    (search time) and the most vertices and states a kernel held, 8 bytes each; and how many queries ended for which reason. The methods share the
    binding of bounded parts and the graph sent to the workers, so these are done once: their time counts in the `seconds` of each."""
    rows, queries, began = [], Rounds(graph.edges.sparkSession).save(queries), time.perf_counter()
    parts = paths.prepared(queries, graph)
    t, edges = parts[0].core()
    engine.on_workers(parts[0].rounds, edges, t)
    shared = time.perf_counter() - began
    for m in methods:
        began = time.perf_counter() - shared
        ends = paths.enumeration_status(queries, graph, m, limit, None, budget, deadline, parts).collect()  # a bounded batch
        n, v = sum(r.answers for r in ends), sum(r.visits or 0 for r in ends)
        rows += [(family, m, "paths", float(n)), (family, m, "visits", float(v)), (family, m, "visits_per_path", v / max(1, n)), (family, m, "seconds", time.perf_counter() - began)]
        rows += [(family, m, "search_seconds", float(sum(r.seconds or 0 for r in ends))), (family, m, "held_bytes", 8.0 * max((r.held or 0 for r in ends), default=0))]
        rows += [(family, m, f"ended_{k}", float(sum(r.status == k for r in ends))) for k in ("done", "limit", "budget", "timeout")]
    return table(graph.edges.sparkSession, rows)


def label_sweep(graph: EdgeGraph, labels: list[str], sources: int = 6, targets: int = 6, least: int = 2, limit: int = 200) -> DataFrame:
    """As the number of labels in the star grows: TRUE answers and seconds of reach and of path-pair within 4 hops; answers and
    states entered by block-and-release."""
    rows = []
    for k in range(least, len(labels) + 1):
        q = Rounds(graph.edges.sparkSession).save(pair_queries(graph, "(" + "+".join(labels[:k]) + ")*", sources, targets))
        got, seconds = timed(lambda q=q: engine.reach(q, graph))
        _, other = timed(lambda q=q: baselines.path_pair_reach(q, graph, 4))
        ends = paths.enumeration_status(q, graph, "block", limit).collect()
        own = f"labels={k}"
        rows += [(own, "visit_once", "seconds", seconds), (own, "visit_once", "true", float(sum(r.reachable for r in got))), (own, "path_pair", "seconds", other)]
        rows += [(own, "block", "paths", float(sum(r.answers for r in ends))), (own, "block", "visits", float(sum(r.visits or 0 for r in ends))), (own, "block", "search_seconds", float(sum(r.seconds or 0 for r in ends)))]
    return graph.edges.sparkSession.createDataFrame(rows, MEASURE)


def scale_sweep(graph: EdgeGraph, regex: str, percents=(20, 40, 60, 80, 100), sources: int = 5, targets: int = 5, limit: int = 200) -> DataFrame:
    """Over growing shares of the edges: seconds and TRUE answers of reach, answers and states entered by block-and-release."""
    rows = []
    q = Rounds(graph.edges.sparkSession).save(pair_queries(graph, regex, sources, targets))
    for p in percents:
        part = graph.fraction(p).stored()
        edges = part.edges.count()
        got, seconds = timed(lambda part=part: engine.reach(q, part))
        ends = paths.enumeration_status(q, part, "block", limit).collect()
        own = f"percent={p}"
        rows += [(own, "graph", "edges", float(edges)), (own, "visit_once", "seconds", seconds), (own, "visit_once", "true", float(sum(r.reachable for r in got)))]
        rows += [(own, "block", "paths", float(sum(r.answers for r in ends))), (own, "block", "visits", float(sum(r.visits or 0 for r in ends)))]
    return graph.edges.sparkSession.createDataFrame(rows, MEASURE)


def extra_memory(graph: EdgeGraph, queries: DataFrame, max_hops: int = 6) -> DataFrame:
    """Rows and bytes that methods hold besides the graph: the product states both sides of visit-once could visit at most
    (those of one side, twice), the half-paths of both sides with or without an answer, and the partial paths of exhaustive
    enumeration. What kernels hold inside a task is `held_bytes` of enumeration_measures."""
    states = engine.candidates(queries, graph, both_sides=False).agg((2 * F.count("*")).alias("n"), F.sum(F.lit(2 * 24)).alias("b")).first()
    ahead, behind, _ = baselines.half_paths(queries, graph, max_hops)
    halves = ahead.unionByName(behind).agg(F.count("*").alias("n"), F.sum(F.size("path") * 8).alias("b")).first()
    held = paths.simple_paths(queries, graph, max_hops).held.agg(F.count("*").alias("n"), F.sum(F.size("vertices") * 8).alias("b")).first()
    rows = [("all", m, k, float(x or 0)) for m, r in (("visit_once", states), ("path_pair", halves), ("exhaustive", held)) for k, x in (("rows", r.n), ("bytes", r.b))]
    return graph.edges.sparkSession.createDataFrame(rows, MEASURE)


def pair_measures(graph: EdgeGraph, family: str, regex: str) -> DataFrame:
    """Seconds and pairs of the pair method and of the prior one, over all sources."""
    rows, took = [], {}
    for m, run in (("pairs", pairs), ("prior", lambda g, x: baselines.pairs_baseline(g, x, max_hops=10**9))):
        began = time.perf_counter()
        n = run(graph, regex).count()
        took[m] = time.perf_counter() - began
        rows += [(family, m, "pairs", float(n)), (family, m, "seconds", took[m])]
    rows.append((family, "prior", "times_pairs", took["prior"] / took["pairs"]))
    return graph.edges.sparkSession.createDataFrame(rows, MEASURE)


def spark_counters(spark, run) -> DataFrame:
    """(metric, value) of what run() makes Spark do: jobs, stages, tasks and failed tasks, from the status tracker."""
    sc = spark.sparkContext
    group = f"rx-{time.monotonic_ns()}"
    sc.setJobGroup(group, "measured")
    try:
        run().write.format("noop").mode("overwrite").save()
        tracker = sc.statusTracker()
        jobs = tracker.getJobIdsForGroup(group)
        infos = [i for j in jobs if (job := tracker.getJobInfo(j)) for k in job.stageIds if (i := tracker.getStageInfo(k))]
    finally:
        sc.setJobGroup("", "")
    rows = [("jobs", len(jobs)), ("stages", len(infos)), ("tasks", sum(i.numCompletedTasks for i in infos)), ("failed_tasks", sum(i.numFailedTasks for i in infos))]
    return spark.createDataFrame(rows, "metric string, value long")
