"""Exact deduplication with a heavy-hitter split, in DataFrame functions only.

A Misra-Gries summary (Spark's approx_top_k keeps a bounded number of counters) finds the digests that
may be frequent; an exact count verifies them. Their winners, a bounded number, are broadcast, so rows
of very large groups are decided where they are read. All other digests go through one shuffle.

Defined results: a null text is an empty one; texts are equal when they agree after each run of white
space became one space; the smallest doc_id stays, a null one before all others (it stays null in the
result); of rows that repeat both doc_id and text, one stays in `deduplicate`, and all are marked kept
in the report; an empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import NULL_ID, SPACE_CLASS, Scratch, public_id

#: Counters of the summary and digests broadcast: fixed bounds, whatever the input.
COUNTERS, WINNERS = 4096, 256
#: A digest is frequent from this many rows on.
FREQUENT = 64


def normalised(text="text"):
    return F.regexp_replace(F.coalesce(F.col(text).cast("string"), F.lit("")), SPACE_CLASS, " ")


def digests(docs: DataFrame) -> DataFrame:
    return docs.select(
        F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc_id"), F.unhex(F.sha2(normalised(), 256)).alias("digest")
    )


def heavy_winners(rows: DataFrame) -> DataFrame:
    """(digest, keep_id, group_size) of frequent digests, counts exact; at most WINNERS rows."""
    likely = rows.agg(F.expr(f"approx_top_k(hex(digest), {WINNERS}, {COUNTERS})").alias("x")).select(F.explode("x").alias("x"))
    likely = likely.where(F.col("x.count") >= FREQUENT).select(F.unhex("x.item").alias("digest"))
    return (
        rows.join(F.broadcast(likely), "digest", "left_semi")
        .groupBy("digest").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
        .where(F.col("group_size") >= FREQUENT)
    )


def exact_groups(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for every row."""
    scratch = Scratch(docs.sparkSession)
    rows = scratch.save(digests(docs), "digests")
    heavy = scratch.save(heavy_winners(rows), "heavy")
    marked = rows.join(F.broadcast(heavy), "digest", "left")
    decided = marked.where("keep_id IS NOT NULL")
    group = Window.partitionBy("digest")
    rest = rows.join(F.broadcast(heavy.select("digest")), "digest", "left_anti").select(
        "digest", "doc_id", F.min("doc_id").over(group).alias("keep_id"), F.count("*").over(group).alias("group_size")
    )
    return decided.unionByName(rest).select(
        public_id("doc_id").alias("doc_id"),
        public_id("keep_id").alias("keep_id"),
        "group_size",
        (F.col("doc_id") == F.col("keep_id")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def deduplicate(docs: DataFrame) -> DataFrame:
    """The rows of docs that stay, columns as they came; repeated rows of a winner stay once."""
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("key")
    winners = exact_groups(docs).where("kept").select(key, F.col("text_sha256").alias("sha")).distinct()
    # the whole row travels as one column, so no name of the caller's can clash
    keyed = docs.select(F.struct("*").alias("row"), key, F.sha2(normalised(), 256).alias("sha"))
    return keyed.join(winners, ["key", "sha"]).dropDuplicates(["key", "sha"]).select("row.*")
