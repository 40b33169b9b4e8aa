"""Connected components of an undirected edge table: local forests, then alternating star contractions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch

#: Nodes above max(HUB, edges / HUB) edges are hubs: 2 * HUB of them at most, so they can be broadcast.
HUB = 4096
#: Edges that one local pass holds.
LOCAL_EDGES = 1 << 20
#: Edges up to which one task holds all that is left: the same roots without further rounds.
ONE_TASK = 1 << 19


def smallest_reachable(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, root of each) of edges held in memory: minima travel over edges and jump along earlier ones."""
    nodes, at = np.unique(np.concatenate((u, v)), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    root = np.arange(len(nodes))
    while True:
        low = np.minimum(root[a], root[b])
        new = root.copy()
        # the roots of both ends take the smaller one as well, so trees hook onto trees
        for x in (a, b, root[a], root[b]):
            np.minimum.at(new, x, low)
        while not np.array_equal(new, jumped := new[new]):
            new = jumped
        if np.array_equal(new, root):
            return nodes, nodes[root]
        root = new


def _forest(batches):
    """Replaces the edges that a task holds by a star for each of their components."""

    def stars(held):
        nodes, root = smallest_reachable(*(np.concatenate(x) for x in zip(*held, strict=True)))
        own = nodes != root
        return pa.record_batch([pa.array(nodes[own]), pa.array(root[own])], names=["u", "v"])

    held, n = [], 0
    for batch in batches:
        held.append(tuple(np.asarray(batch.column(i)) for i in (0, 1)))
        n += batch.num_rows
        if n >= LOCAL_EDGES:
            yield stars(held)
            held, n = [], 0
    if n:
        yield stars(held)


def connected_components(edges: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """(node, root) for every node of (u, v): root is the smallest node of its component.

    First each task contracts its own edges. What is left goes to one task if it is ONE_TASK edges at most. If not, round by round, all larger neighbours of a node move to
    its smallest one, and after that the smaller ones. Hubs are few and their minima broadcast, so the edges
    of a large component stay where they are read; the edges of other nodes meet by a shuffle.
    """
    local = edges.select(F.col("u").cast("long"), F.col("v").cast("long")).where("u <> v").mapInArrow(_forest, "u long, v long")
    now = scratch.save(local.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), f"{name}-0")
    turn, before = 0, None
    while True:
        stats = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(stats) == before or not stats[0]:
            break
        if stats[0] <= ONE_TASK:
            now = scratch.save(now.coalesce(1).mapInArrow(_forest, "u long, v long"), f"{name}-whole")
            break
        before = tuple(stats)
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        lows = scratch.save(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("low"), F.count("*").alias("n")), f"{name}-low-{turn}")
        hubs = lows.where(F.col("n") > max(HUB, stats[0] // HUB)).select("u", F.col("low").alias("hub_low"))
        # larger neighbours of u move to the smallest one around u
        marked = both.where("v > u").join(F.broadcast(hubs), "u", "left")
        plain = marked.where("hub_low IS NULL").drop("hub_low").join(lows.select("u", "low"), "u")
        moved = marked.where("hub_low IS NOT NULL").withColumnRenamed("hub_low", "low").unionByName(plain)
        large = moved.select(F.col("v").alias("u"), F.col("low").alias("v")).where("u <> v").distinct()
        # smaller neighbours of u, and u itself, move to the smallest
        low = large.groupBy("u").agg(F.min("v").alias("low"))
        small = large.join(low, "u").select(F.col("v").alias("u"), F.col("low").alias("v")).unionByName(low.select("u", F.col("low").alias("v")))
        turn += 1
        now = scratch.save(small.where("u <> v").distinct(), f"{name}-{turn}")
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return now.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("root")).unionByName(roots)
