"""Events as a stream of edges: windows, duplicates, word matching by key, standing reach queries, joins."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rxpath.operators.engine import Tables, step, tables
from rxpath.plans.automaton import compile_dfa
from rxpath.plans.regex import parse_regex
from rxpath.scratch import Rounds

EVENTS = "event_id BIGINT, ts TIMESTAMP, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"


def edge_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Replays the events table as a file stream."""
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "events*").parquet(sf_dir)


def run_once(stream: DataFrame, name: str) -> DataFrame:
    """Runs a stream over what is there into files of the shared folder: for replays and tests."""
    spark = stream.sparkSession
    root = Rounds(spark).root
    q = stream.writeStream.format("parquet").queryName(name).outputMode("append").option("path", f"{root}/{name}").option("checkpointLocation", f"{root}/{name}-checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{root}/{name}")


def label_windows(stream: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str = "30 minutes", gap: str = "6 hours", delay: str = "10 minutes") -> DataFrame:
    """Counts of labels by window, behind a watermark; sessions by user."""
    marked = stream.withWatermark("ts", delay)
    if kind == "session":
        return marked.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")
    w = F.window("ts", size) if kind == "tumbling" else F.window("ts", size, slide)
    return marked.groupBy(w.alias("w"), F.col("event_type").alias("label")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "label", "n")


def dedup_edges(stream: DataFrame, delay: str = "1 day", keys=("user_id", "event_type", "ts")) -> DataFrame:
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(list(keys))


def match_words(stream: DataFrame, regex: str) -> DataFrame:
    """(user_id, event_id): events at which a user's labels so far spell a word; the automaton's state is kept by user.

    Order is that of arrival: inside a micro-batch events are put in order of (ts, event_id), and an event older than one of an
    earlier micro-batch is left out, as it could only change what was already told. Give it sources in order of time.
    """
    dfa = compile_dfa(parse_regex(regex))

    def run(key, frames, state):
        at, seen = state.get if state.exists else (0, None)
        step, rows = dfa.step(), []
        pdf = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        for ts, event_id, label in zip(pdf.ts, pdf.event_id, pdf.event_type, strict=True):
            if seen is not None and ts.value < seen:
                continue
            at = step.get((at, label), -1) if at >= 0 else -1
            if at in dfa.finals:
                rows.append((key[0], event_id))
        state.update((at, max(seen or 0, int(pdf.ts.iloc[-1].value))))
        yield pd.DataFrame(rows, columns=["user_id", "event_id"])

    return stream.groupBy("user_id").applyInPandasWithState(run, "user_id long, event_id long", "at int, seen long", "append", "NoTimeout")


def join_static(stream: DataFrame, table: DataFrame, key: str) -> DataFrame:
    """Each event with the columns of a static table of the same key; events without a partner stay."""
    return stream.join(table, key, "left")


def join_stream(left: DataFrame, right: DataFrame, bound: str = "10 minutes") -> DataFrame:
    """Pairs of events of a user, right within `bound` after left; watermarks let old state go."""
    a = left.withWatermark("ts", bound).select("user_id", "event_id", "ts")
    b = right.withWatermark("ts", bound).select(F.col("user_id").alias("r_user"), F.col("event_id").alias("r_event"), F.col("ts").alias("r_ts"))
    return a.join(b, F.expr(f"user_id = r_user AND r_ts > ts AND r_ts <= ts + INTERVAL {bound}"))


class StandingReach:
    """Standing visit-once queries over a growing edge set: each micro-batch of edges adds what it makes reachable."""

    def __init__(self, spark: SparkSession, queries: list[tuple[int, int, int]], regex: str):
        self.t: Tables = tables(spark, {0: parse_regex(regex)})
        self.rounds = Rounds(spark)
        seeds = spark.createDataFrame([(q, 0, s, 0) for q, s, _ in queries], "sub long, rx int, v long, a int")
        self.goals = spark.createDataFrame([(q, t) for q, _, t in queries], "sub long, v long")
        self.visited = self.rounds.save(seeds)
        self.edges: DataFrame | None = None

    def add(self, edges: DataFrame, epoch: int = 0) -> None:
        """For foreachBatch: (src, label, dst) rows. Only states that the new edges touch start a new frontier."""
        new = self.rounds.save(edges.select("src", "label", "dst").distinct())
        self.edges = new if self.edges is None else self.edges.unionByName(new)
        front, own = self.visited, new
        while True:
            nxt = step(front, own, self.t.moves).select("sub", "rx", F.col("nv").alias("v"), F.col("na").alias("a")).distinct()
            front = self.rounds.save(nxt.join(self.visited, ["sub", "rx", "v", "a"], "left_anti"))
            if front.isEmpty():
                return
            self.visited, own = self.visited.unionByName(front), self.edges

    def follow(self, stream: DataFrame) -> None:
        """Takes in a stream of edges (src, label, dst), micro-batch by micro-batch, until what is there has been read."""
        q = stream.writeStream.foreachBatch(self.add).option("checkpointLocation", f"{self.rounds.root}/checkpoint").trigger(availableNow=True).start()
        q.awaitTermination()

    def answers(self) -> DataFrame:
        hit = self.visited.join(self.t.finals, ["rx", "a"], "left_semi").join(self.goals, ["sub", "v"], "left_semi")
        got = hit.select("sub").distinct().withColumn("hit", F.lit(True))
        return self.goals.join(got, "sub", "left").select(F.col("sub").alias("query_id"), F.coalesce("hit", F.lit(False)).alias("reachable"))


