"""All connected pairs of `pre·core` (or `core·suf`) expressions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rxpath.plans.regex import EMPTY, longest_word, parse_regex, reverse, word_length
from rxpath.plans.automaton import compile_dfa
from rxpath.plans.sandwich import Sandwich, plan
from rxpath.scratch import Rounds
from rxpath.sources.graph import EdgeGraph

from .engine import bind, closure, reach_core, tables


def pairs(graph: EdgeGraph, regex: str, sources: DataFrame | None = None) -> DataFrame:
    """(src, dst) joined by a simple path of the expression; sources (v): only these as src (as dst, for core·suf).

    Prefixes of all sources are bound at once; those of one source with the same vertices to keep out of share one
    closure, whatever their ends. Every pair of a closed core with an empty word includes the prefix's own end.
    """
    spark = graph.edges.sparkSession
    out, parts, once = None, plan(parse_regex(regex)) or _refuse(regex), False
    for s in parts:
        backward = s.suf != EMPTY
        if backward and s.pre != EMPTY:
            found = _bound_on_both_sides(graph, s, sources)
            out = found if out is None else out.union(found)
            continue
        g, own = (graph.reverse(), s.reversed()) if backward else (graph, s)
        rounds = Rounds(spark)
        start = (sources or g.vertices()).select(F.col("v").alias("source"), F.lit(0).alias("rx"))
        pre_t, core_t = tables(spark, {0: own.pre}), tables(spark, {0: own.core})
        if own.pre == EMPTY:
            # no prefix to share: each source is its own sub-query, and one state an end gives each pair once
            seeds = start.select(F.col("source").alias("sub"), "rx", F.col("source").alias("v"), F.lit(0).alias("a")).distinct()
            found = closure(rounds, seeds, g.where(core_t.labels).edges, core_t).join(core_t.finals, ["rx", "a"], "left_semi")
            found = found.select(F.col("v").alias("src"), F.col("sub").alias("dst")) if backward else found.select(F.col("sub").alias("src"), F.col("v").alias("dst"))
            out, once = found if out is None else out.union(found), len(compile_dfa(own.core).finals) == 1
            continue
        bound = rounds.save(bind(start, g.where(pre_t.labels).edges, pre_t, longest_word(own.pre), "source", True))
        bound = bound.select("source", F.element_at("path", -1).alias("v"), F.sort_array(F.slice("path", 1, F.size("path") - 1)).alias("banned"))
        alone = word_length(own.pre) == 1
        if alone:  # a source keeps out itself: it is its own sub-query
            seeds = bound.select(F.col("source").alias("sub"), F.lit(0).alias("rx"), "banned", "v", F.lit(0).alias("a")).distinct()
        else:
            shared = rounds.save(bound.groupBy("source", "banned").agg(F.collect_set("v").alias("v")).withColumn("sub", F.monotonically_increasing_id()))
            seeds = shared.select("sub", F.lit(0).alias("rx"), "banned", F.explode("v").alias("v"), F.lit(0).alias("a"))
        ends = closure(rounds, seeds, g.where(core_t.labels).edges, core_t).join(core_t.finals, ["rx", "a"], "left_semi").select("sub", F.col("v").alias("end"))
        # the size of a closure is not known beforehand: taken for small, it would be sent to the driver
        found = ends.withColumnRenamed("sub", "source") if alone else ends.hint("merge").join(shared.select("sub", "source"), "sub").select("source", "end")
        found = found.select(F.col("end").alias("src"), F.col("source").alias("dst")) if backward else found.toDF("src", "dst")
        once = alone and len(compile_dfa(own.core).finals) == 1
        out = found if out is None else out.union(found)
    return out if once and len(parts) == 1 else out.distinct()


def _bound_on_both_sides(graph: EdgeGraph, s: Sandwich, sources: DataFrame | None) -> DataFrame:
    """Pairs of pre·core·suf: closures of the prefixes tell which suffixes may follow; only those become sub-queries."""
    spark = graph.edges.sparkSession
    rounds = Rounds(spark)
    pre_t, core_t, suf_t = tables(spark, {0: s.pre}), tables(spark, {0: s.core}), tables(spark, {0: reverse(s.suf)})
    at = lambda v, name: v.select(F.col("v").alias(name), F.lit(0).alias("rx"))
    pre = rounds.save(bind(at(sources or graph.vertices(), "source"), graph.where(pre_t.labels).edges, pre_t, longest_word(s.pre), "source", True)
                      .select("source", F.col("path").alias("pre"), F.element_at("path", -1).alias("origin")).distinct())
    suf = rounds.save(bind(at(graph.vertices(), "target"), graph.reverse().where(suf_t.labels).edges, suf_t, longest_word(s.suf), "target", False)
                      .select("target", F.col("path").alias("suf"), F.element_at("path", 1).alias("goal")).distinct())
    core = graph.where(core_t.labels).edges
    pre = rounds.save(pre.withColumn("id", F.monotonically_increasing_id()))
    seen = closure(rounds, pre.select(F.col("id").alias("sub"), F.lit(0).alias("rx"), F.slice("pre", 1, F.size("pre") - 1).alias("banned"), F.col("origin").alias("v"), F.lit(0).alias("a")), core, core_t)
    ends = seen.join(core_t.finals, ["rx", "a"], "left_semi").select(F.col("sub").alias("id"), F.col("v").alias("goal")).distinct()
    common = F.array_intersect("pre", "suf")
    empty_word = F.lit(0 in compile_dfa(s.core).finals)
    fine = F.when(F.col("origin") == F.col("goal"), empty_word & (F.size(common) == 1)).otherwise(F.size(common) == 0)
    banned = F.array_except(F.array_union("pre", "suf"), F.array("origin", "goal")).alias("banned")
    subs = rounds.save(pre.join(ends, "id").join(suf, "goal").where(fine).select(F.monotonically_increasing_id().alias("sub"), F.lit(0).alias("rx"), "source", "target", "origin", "goal", banned))
    solved = reach_core(rounds, subs, core, core_t)
    return subs.join(solved, "sub", "left_semi").select(F.col("source").alias("src"), F.col("target").alias("dst"))


def _refuse(regex: str):
    raise ValueError(f"{regex!r} is not a union of bounded and closed parts")
