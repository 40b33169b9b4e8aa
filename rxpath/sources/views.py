"""Graph views over the given tables."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .graph import EdgeGraph, edge_set, load_table


def _flow(spark: SparkSession, sf_dir: str, key: str, label, when=None) -> EdgeGraph:
    """The key of a line, to that of the order's next line, in a total order."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity")
    lines = load_table(spark, sf_dir, "lineitem").select(
        F.col(key).alias("src"), label.alias("label"), F.lead(key).over(w).alias("dst"), "l_shipdate"
    )
    return EdgeGraph(edge_set((lines.where(when) if when is not None else lines).where("dst IS NOT NULL")))


def part_flow(spark, sf_dir):
    return _flow(spark, sf_dir, "l_partkey", F.col("l_returnflag"))


def part_flow_q(spark, sf_dir):
    return _flow(spark, sf_dir, "l_partkey", F.col("l_returnflag"), "l_shipdate >= '1997-01-01' AND l_shipdate < '1997-04-01'")


def supplier_flow(spark, sf_dir):
    return _flow(spark, sf_dir, "l_suppkey", F.concat("l_returnflag", "l_linestatus"))


def supplier_flow_2w(spark, sf_dir):
    return _flow(spark, sf_dir, "l_suppkey", F.concat("l_returnflag", "l_linestatus"), "l_shipdate >= '1997-01-01' AND l_shipdate < '1997-01-15'")


def user_flow(spark, sf_dir, until: str | None = None) -> EdgeGraph:
    """The user of an event, to that of the next event."""
    events = load_table(spark, sf_dir, "events").select("ts", "event_id", "user_id", "event_type")
    if until:
        events = events.where(F.col("ts") < F.lit(until).cast("timestamp"))
    # one total order over the stream: ranges of ts are sorted apart, and each range's first row closes the one before
    ranged = events.withColumn("day", F.date_trunc("day", "ts"))
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    inner = ranged.withColumn("dst", F.lead("user_id").over(w))
    heads = ranged.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("head"))
    nxt = heads.withColumn("next", F.lead("head").over(Window.orderBy("day"))).select("day", "next")  # a row for each day
    full = inner.join(F.broadcast(nxt), "day").select(F.col("user_id").alias("src"), F.col("event_type").alias("label"), F.coalesce("dst", "next").alias("dst"))
    return EdgeGraph(edge_set(full.where("dst IS NOT NULL")))


def user_flow_2d(spark, sf_dir):
    return user_flow(spark, sf_dir, "2024-01-03 00:00:00")


def user_flow_1d(spark, sf_dir):
    return user_flow(spark, sf_dir, "2024-01-02 00:00:00")


#: Offsets that keep the ids of the entity types apart.
ENTITY_BASE = {"customer": 10**12, "orders": 2 * 10**12, "part": 3 * 10**12, "supplier": 4 * 10**12, "nation": 5 * 10**12, "region": 6 * 10**12}


def entity(spark, sf_dir) -> EdgeGraph:
    t = lambda n: load_table(spark, sf_dir, n)
    e = lambda df, a, ta, label, b, tb: df.select((F.col(a) + ENTITY_BASE[ta]).alias("src"), F.lit(label).alias("label"), (F.col(b) + ENTITY_BASE[tb]).alias("dst"))
    parts = [
        e(t("orders"), "o_custkey", "customer", "placed", "o_orderkey", "orders"),
        e(t("lineitem"), "l_orderkey", "orders", "contains", "l_partkey", "part"),
        e(t("lineitem"), "l_partkey", "part", "supplied_by", "l_suppkey", "supplier"),
        e(t("customer"), "c_custkey", "customer", "lives_in", "c_nationkey", "nation"),
        e(t("supplier"), "s_suppkey", "supplier", "lives_in", "s_nationkey", "nation"),
        e(t("nation"), "n_nationkey", "nation", "part_of", "n_regionkey", "region"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return EdgeGraph(edge_set(out))


def turn_chain(spark, sf_dir) -> EdgeGraph:
    w = Window.partitionBy("conv_id").orderBy("turn")
    c = load_table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", F.lead("turn").over(w).alias("next"))
    at = lambda col: F.col("conv_id") * 1000 + F.col(col)
    return EdgeGraph(edge_set(c.where("next IS NOT NULL").select(at("turn").alias("src"), F.col("role").alias("label"), at("next").alias("dst"))))


def digest_id(text):
    """A positive id of a string, the same in any engine."""
    return F.conv(F.substring(F.md5(text), 1, 14), 16, 10).cast("long")


def page_links(spark, sf_dir) -> EdgeGraph:
    """Page to href token and back; label: the site language in the url."""
    p = load_table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"://[^/]+/([a-z]{2})/", 1).alias("label"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    one = p.select(F.col("page_id").alias("src"), "label", digest_id(F.col("href")).alias("dst"))
    return EdgeGraph(edge_set(one)).mirror()


#: A line of more documents than this links them through a vertex of its own: its pairs would grow with the square.
MOST_PAIRED = 20


def doc_sim(spark, sf_dir) -> EdgeGraph:
    """Documents that share a trimmed line of 20 characters or more, both ways; a line of over MOST_PAIRED documents
    joins each of them to the line's vertex, a negative id, and back."""
    lines = load_table(spark, sf_dir, "documents").where("doc_id IS NOT NULL").select("doc_id", F.explode(F.transform(F.split("text", "\n"), lambda x: F.trim(x))).alias("line")).where("length(line) >= 20")
    lines = lines.select("doc_id", digest_id(F.col("line")).alias("line")).distinct()
    shared = lines.join(lines.groupBy("line").agg(F.count("*").alias("n")).where("n > 1"), "line")
    few = shared.where(F.col("n") <= MOST_PAIRED)
    pair = few.select(F.col("doc_id").alias("src"), "line").join(few.select(F.col("doc_id").alias("dst"), "line"), "line")
    hub = shared.where(F.col("n") > MOST_PAIRED).select(F.col("doc_id").alias("src"), (-1 - F.col("line")).alias("dst"))
    links = pair.select("src", "dst").unionByName(hub).unionByName(hub.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    return synthetic_labels(EdgeGraph(edge_set(links.withColumn("label", F.lit("line")))), 8)


def synthetic_labels(g: EdgeGraph, labels: int, alpha: float = 1.7, seed: str = "7") -> EdgeGraph:
    """Exponentially distributed labels, rate labels/alpha, from a digest of the edge."""
    key = F.md5(F.concat_ws("|", F.lit(seed), F.col("src").cast("string"), F.col("dst").cast("string")))
    u = F.conv(F.substring(key, 1, 8), 16, 10).cast("double") / F.lit(2.0**32)
    x = -F.log(1 - u) / F.lit(labels / alpha)
    return EdgeGraph(g.edges.withColumn("label", F.concat(F.lit("l"), F.least(F.lit(labels - 1), F.floor(F.lit(labels) * x)).cast("string"))).distinct())


#: Vectors of one block: two blocks are scored in one task.
KNN_BLOCK = 1024


def _may_be_near(k: int):
    """(src, dst) that can be among the k nearest of src: of a block's vectors those whose score is at most a rounding below its
    k-th best. Vectors with a null or non-finite component, of another length or of norm 0 are left to the exact score."""

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(list(batches))
        ids, side, vectors = t.column("vec_id").to_numpy(), t.column("side").to_numpy(), t.column("e").to_pylist()
        dims = Counter(len(x) for x in vectors if x).most_common(1)
        plain = np.array([bool(x) and len(x) == dims[0][0] and None not in x for x in vectors])
        e = np.zeros((len(ids), dims[0][0] if dims else 1))
        if plain.any():
            e[plain] = np.array([x for x, p in zip(vectors, plain, strict=True) if p], np.float64)
        with np.errstate(all="ignore"):
            norm = np.sqrt((e * e).sum(axis=1))
            plain &= np.isfinite(norm) & (norm > 1e-150)
            e[plain] /= norm[plain, None]
        e[~plain] = 0
        here = np.flatnonzero(side != 1)
        there = np.flatnonzero(side == 1) if (side == 1).any() else here
        score = e[here] @ e[there].T
        score[:, ~plain[there]] = -np.inf
        score[ids[here][:, None] == ids[there]] = -np.inf
        kth = np.partition(score, -min(k, len(there)), axis=1)[:, -min(k, len(there))] if len(there) else np.zeros(len(here))
        near = (score >= kth[:, None] - 1e-9) | ~plain[there] | ~plain[here][:, None]
        a, b = np.nonzero(near & (ids[here][:, None] != ids[there]))
        yield pa.record_batch([pa.array(ids[here][a]), pa.array(ids[there][b])], names=["src", "dst"])

    return run


def vec_knn(spark, sf_dir, k: int = 3) -> EdgeGraph:
    """Each vector to its k nearest by cosine, mirrored under the source's label. All pairs are scored, block by block in tasks;
    those that can be among the k nearest are scored again in double precision, term by term, and ranked."""
    v = load_table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e"), F.col("label").cast("string").alias("label"))
    # rows that repeat a vec_id, or have none, cannot be told apart by it
    single = v.groupBy("vec_id").agg(F.count("*").alias("n"))
    if not single.where("n > 1 OR vec_id IS NULL").isEmpty():
        return _nearest(v, None, k)
    n = max(1, -(-v.count() // KNN_BLOCK))
    own = v.select(F.col("vec_id").cast("long").alias("vec_id"), "e", F.pmod(F.xxhash64("vec_id"), F.lit(n)).cast("int").alias("block"))
    every = F.sequence(F.lit(0), F.lit(n - 1))
    here = own.select("vec_id", "e", F.col("block").alias("x"), F.explode(every).alias("y"), F.lit(0).alias("side"))
    there = own.select("vec_id", "e", F.explode(every).alias("x"), F.col("block").alias("y"), F.lit(1).alias("side")).where("x <> y")
    pairs = here.unionByName(there).groupBy("x", "y").applyInArrow(_may_be_near(k), "src long, dst long")
    return _nearest(v, pairs, k)


def _nearest(v: DataFrame, pairs: DataFrame | None, k: int) -> EdgeGraph:
    """The k nearest by exact scores: of the pairs (src, dst), or of all."""
    norm = F.sqrt(F.aggregate("e", F.lit(0.0), lambda a, x: a + x * x))
    v = v.withColumn("e", F.transform("e", lambda x: x / norm))
    a, b = v.select(F.col("vec_id").alias("src"), F.col("e").alias("ea"), "label"), v.select(F.col("vec_id").alias("dst"), F.col("e").alias("eb"))
    both = a.join(b, F.col("src") != F.col("dst")) if pairs is None else a.join(pairs, "src").join(b, "dst")
    score = F.aggregate(F.zip_with("ea", "eb", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    w = Window.partitionBy("src").orderBy(F.desc("score"), "dst")
    near = both.select("src", "label", "dst", score.alias("score")).withColumn("r", F.row_number().over(w)).where(F.col("r") <= k)
    return EdgeGraph(edge_set(near)).mirror()


def fixture(spark: SparkSession, rows: list[tuple[int, str, int]]) -> EdgeGraph:
    return EdgeGraph(edge_set(spark.createDataFrame(rows, "src long, label string, dst long")))


def fig1(spark) -> EdgeGraph:
    zero = [(0, 1), (0, 2), (1, 2), (2, 1), (2, 3), (3, 1)]
    one = [(1, 7), (3, 4), (3, 5), (4, 1), (5, 4), (5, 6)]
    return fixture(spark, [(a, "0", b) for a, b in zero] + [(a, "1", b) for a, b in one])


def trap(spark) -> EdgeGraph:
    rows = [(0, "0", 1)] + [(1, "0", i) for i in range(2, 10)] + [(i, "0", j) for i in range(2, 9) for j in (*range(2, 9), 1, 9) if i != j]
    chain = [1, 10, 11, 12, 13, 14, 15]
    return fixture(spark, rows + [(a, "1", b) for a, b in zip(chain[:-1], chain[1:], strict=True)])


def as_queries(df: DataFrame) -> DataFrame:
    return df.select("query_id", "regex", "source", "target")
