"""Query batches for the experiments: families, random expressions, stratified reach queries."""

from __future__ import annotations

import hashlib
import random

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rxpath.sources.graph import EdgeGraph

#: The expression classes seen in query logs, with their shares in percent and whether a
#: label-set star, and a bounded-closed-bounded expression, can say them.
LOG_CLASSES = (
    ("a*", 50.48, True, True),
    ("a1·a2·a3", 24.26, False, True),
    ("a·b*", 17.07, False, True),
    ("a1+a2+a3", 5.52, False, True),
    ("a·b*·c*", 1.49, False, True),
    ("(a1+a2+a3)*", 0.60, True, True),
    ("a·b*·c", 0.22, False, True),
    ("a*·b*", 0.11, False, True),
    ("ε+a1+a2", 0.06, False, True),
    ("a·b·c*", 0.05, False, True),
)


def family(name: str, labels: list[str]) -> str:
    """Q1 a*, Q2 a·b*, Q3 a·b*·c*, Q4 (a1+…)*, Q5 a1·a2·…"""
    a, b, c = (labels * 3)[:3]
    return {"Q1": f"{a}*", "Q2": f"{a}·{b}*", "Q3": f"{a}·{b}*·{c}*", "Q4": "(" + "+".join(labels) + ")*", "Q5": "·".join(labels)}[name]


def random_sandwich(alphabet: list[str], seed: int) -> str:
    """Q6: a core of two to six labels in one of two forms, with a bounded prefix and suffix of one to four letters, each optional."""
    r = random.Random(int(hashlib.md5(f"q6|{seed}".encode()).hexdigest(), 16))
    core = [r.choice(alphabet) for _ in range(r.randint(2, 6))]
    parts = ["(" + "+".join(sorted(set(core))) + ")*" if r.random() < 0.5 else "·".join(f"{x}*" for x in core)]
    side = lambda: "·".join(r.choice(alphabet) for _ in range(r.randint(1, 4)))
    if r.random() < 0.5:
        parts.insert(0, side())
    if r.random() < 0.5:
        parts.append(side())
    return "·".join(parts)


def pair_queries(graph: EdgeGraph, regex: str, sources: int, targets: int) -> DataFrame:
    """(query_id, regex, source, target): the sources and targets first by digest, crossed. Bounded by sources * targets rows."""
    v = graph.vertices()
    pick = lambda salt, n, name: v.select(F.col("v").alias(name)).orderBy(F.md5(F.concat(F.lit(salt), F.col(name).cast("string"))), name).limit(n)
    both = pick("s", sources, "source").crossJoin(pick("t", targets, "target"))  # a few rows each
    return both.select((F.col("source") * 1000003 + F.col("target")).alias("query_id"), F.lit(regex).alias("regex"), "source", "target")


def make_queries(graph: EdgeGraph, regex: str, n_true: int, n_false: int, tries: int = 40) -> DataFrame:
    """(query_id, regex, source, target, expected): stratified by the exact answer; fewer where the graph has fewer."""
    from rxpath.operators.engine import reach

    q = pair_queries(graph, regex, tries, tries)
    known = q.join(reach(q, graph), "query_id").withColumnRenamed("reachable", "expected")
    part = lambda yes, n: known.where(F.col("expected") == yes).orderBy(F.md5(F.col("query_id").cast("string")), "query_id").limit(n)
    return part(True, n_true).unionByName(part(False, n_false))


def random_batch(graph: EdgeGraph, alphabet: list[str], seeds: tuple[int, ...], sources: int, targets: int) -> DataFrame:
    """Q6: one random expression for each seed, over the same sources and targets; query ids start at seed * 10**13."""
    out = None
    for seed in seeds:
        q = pair_queries(graph, random_sandwich(alphabet, seed), sources, targets).withColumn("query_id", F.col("query_id") + seed * 10**13)
        out = q if out is None else out.unionByName(q)
    return out
