"""Weakly connected components, by minima that travel over edges and jump along earlier ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rxpath.scratch import Rounds
from rxpath.sources.graph import EdgeGraph


def components(graph: EdgeGraph) -> DataFrame:
    """(v, component): the smallest vertex joined to v by edges of either direction."""
    rounds = Rounds(graph.edges.sparkSession)
    both = rounds.save(graph.edges.select("src", "dst").union(graph.edges.select("dst", "src")).distinct())
    now = rounds.save(both.groupBy(F.col("src").alias("v")).agg(F.min("dst").alias("m")).select("v", F.least("v", "m").alias("c")))
    while True:
        near = both.join(now, both.dst == now.v).groupBy("src").agg(F.min("c").alias("n"))
        jump = now.select(F.col("v").alias("jv"), F.col("c").alias("j"))
        nxt = now.join(near, F.col("v") == F.col("src")).join(jump, F.col("c") == F.col("jv")).select("v", F.least("c", "n", "j").alias("x"), "c")
        nxt = rounds.save(nxt)
        now = nxt.select("v", F.col("x").alias("c"))
        if nxt.where("x <> c").isEmpty():
            return now.select("v", F.col("c").alias("component"))
