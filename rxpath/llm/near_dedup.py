"""Near-duplicate classes by a forest of sorted MinHash signatures, links confirmed on full shingle sets.

Every distinct shingle set is one node with one signature. Tree t of the forest sorts signatures from
their value 4t on, wrapping around. Nodes whose first values agree form a region of the tree. A small
region is compared whole. A larger one goes as deep as its signatures differ: in sorted order each node
looks at its NEAR neighbours on either side, those with which it shares the longest prefixes, and the one
of either side whose signature agrees best becomes its candidate. So candidates grow with the nodes, not
with the square of a region. Candidates whose signatures agree in too few places (4.8 standard deviations
below the threshold) are none.

Every node asks for its two best candidates first; those that are confirmed contract classes. Then every
candidate left between two classes is tested. Larger regions that still hold several classes are then compared
whole, on full sets: sorted by class and size they are cut into blocks, and each two blocks whose nodes could
give a link between classes meet in one task. Nodes of one class are not compared, so a region that is one class
costs nothing here, and one with few strays the strays times its nodes.

So every pair that shares a region and is not joined by other links is compared. A pair of similarity 0.8 shares
no region in one case in two million.

Defined results: a null or blank text has an empty set, linked with nothing; a text below `width` words
is one shingle; copies share a class; rows with one doc_id are one document, linked with what any of its
texts is linked with; a null doc_id sorts first and stays null; an empty table gives an empty result;
extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import NULL_ID, Scratch, keyed_texts, public_id, string_parts, text_slices
from .components import connected_components
from .packed import runs
from .tokens import forget
from .wordhash import Words, mix

TREES, DEPTH = 28, 4
HASHES = TREES * DEPTH
#: Regions up to SMALL are compared whole; in larger ones a node looks at NEAR neighbours on either side.
SMALL, NEAR = 8, 16
#: Candidates that a node asks for before the rest is tested.
ASKED = 2
#: Shingles of a block of a larger region; a node counts as NODE_COST more.
BLOCK, NODE_COST = 1 << 17, 256
_rng = np.random.default_rng(99)
_MUL = _rng.integers(1, 2**63, HASHES, dtype=np.uint64) | np.uint64(1)
_ADD = _rng.integers(0, 2**63, HASHES, dtype=np.uint64)


def shingles(raw: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, bounds): the sorted distinct shingle hashes of each text."""
    w = Words(raw, offsets, lower=True)
    size = np.minimum(w.count, width)
    fit = w.place + size[w.doc] <= w.count[w.doc]
    at = np.flatnonzero(fit)
    h = np.zeros(len(at), np.uint64)
    for n in range(1, width + 1):
        own = size[w.doc[at]] == n
        if own.any():
            h[own] = w.windows(at[own], n)
    doc = w.doc[at]
    order = np.lexsort((h, doc))
    h, doc = h[order], doc[order]
    first = runs(doc, h)[:-1] if len(h) else np.zeros(0, np.int64)
    h, doc = h[first], doc[first]
    return h, np.searchsorted(doc, np.arange(w.n_docs + 1))


def signatures(h: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """One row of HASHES 32-bit values for each set; empty sets get zeros."""
    full = np.flatnonzero(np.diff(bounds) > 0)
    out = np.zeros((len(bounds) - 1, HASHES), np.uint32)
    if len(full):
        starts = bounds[full]
        for j in range(HASHES):
            out[full, j] = np.minimum.reduceat(h * _MUL[j] + _ADD[j], starts) >> np.uint64(32)
    return out


def _digests(h: np.ndarray, bounds: np.ndarray) -> list[bytes]:
    size = np.diff(bounds)
    out = []
    for salt in (0, 1):
        total = np.concatenate(([np.uint64(0)], np.cumsum(mix(h ^ np.uint64(salt * 0x9E3779B97F4A7C15)), dtype=np.uint64)))
        out.append(total[bounds[1:]] - total[bounds[:-1]])
    rows = np.empty(len(size), np.dtype([("a", "<u8"), ("b", "<u8"), ("n", "<u4")]))
    rows["a"], rows["b"], rows["n"] = out[0], out[1], size
    return [x.tobytes() for x in rows]


def _sign(width: int):
    """Signatures shortened to one byte a value, and the region of each tree."""

    def run(batches):
        forget()
        for batch in batches:
            for part in text_slices(batch):
                h, bounds = shingles(*string_parts(part.column(2)), width)
                sig = signatures(h, bounds)
                keys = np.stack([_region_keys(sig, t) for t in range(TREES)], axis=1).view(np.int64)
                n = part.num_rows
                yield pa.record_batch(
                    [
                        part.column(0), part.column(1), pa.array(np.diff(bounds), pa.int64()), pa.array(_digests(h, bounds), pa.binary()),
                        pa.array([x.tobytes() for x in sig.astype(np.uint8)], pa.binary()),
                        pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * TREES, pa.int32()), pa.array(keys.ravel(), pa.int64())),
                    ],
                    names=["doc_id", "rk", "n_shingles", "digest", "sig", "keys"],
                )

    return run


_SIGNED = "doc_id long, rk long, n_shingles long, digest binary, sig binary, keys array<long>"


def _region_keys(sig: np.ndarray, tree: int) -> np.ndarray:
    key = np.full(len(sig), tree, np.uint64)
    for j in range(tree * DEPTH, tree * DEPTH + DEPTH):
        key = mix(key ^ mix(sig[:, j].astype(np.uint64) + np.uint64(1)))
    return key


def _neighbours(least: float):
    """Candidates of a sorted stream of (key, crowded, turned, node); the last rows of a batch meet the next batch's.

    All pairs of a small region; of a crowded one the best follower and the best predecessor of each row.
    """

    def run(batches):
        kept = None
        for batch in batches:
            if not batch.num_rows:
                continue
            sig = string_parts(batch.column(2))[0].reshape(-1, HASHES)
            now = (*(np.asarray(batch.column(i)) for i in (0, 1)), sig, np.asarray(batch.column(3)))
            held = 0
            if kept is not None:
                held = len(kept[0])
                now = tuple(np.concatenate((x, y)) for x, y in zip(kept, now, strict=True))
            key, crowded, sig, node = now
            n = len(key)
            best = np.zeros((2, n))
            who = np.full((2, n), -1)
            pairs = []
            for step in range(1, NEAR + 1):
                a = np.arange(max(0, held - step), n - step)
                a = a[(key[a] == key[a + step]) & (crowded[a] | (step < SMALL))]
                if not len(a):
                    continue
                same = (sig[a] == sig[a + step]).mean(axis=1)
                a, same = a[same >= least], same[same >= least]
                whole = ~crowded[a]
                pairs.append((a[whole], a[whole] + step, same[whole]))
                for own, other, side in ((a, a + step, 0), (a + step, a, 1)):
                    better = ~whole & (same > best[side][own])
                    best[side][own[better]], who[side][own[better]] = same[better], other[better]
            for side in (0, 1):
                at = np.flatnonzero(who[side] >= 0)
                pairs.append((at, who[side][at], best[side][at]))
            a, b, same = (np.concatenate(x) for x in zip(*pairs, strict=True))
            yield pa.record_batch([pa.array(np.minimum(node[a], node[b])), pa.array(np.maximum(node[a], node[b])), pa.array(same)], names=["a", "b", "same"])
            kept = tuple(x[max(0, n - NEAR) :] for x in now)

    return run


def _sets(width: int):
    def run(batches):
        for batch in batches:
            for part in text_slices(batch):
                h, bounds = shingles(*string_parts(part.column(1)), width)
                yield pa.record_batch([part.column(0), pa.array([h[a:b].tobytes() for a, b in zip(bounds[:-1], bounds[1:], strict=True)], pa.binary())], names=["node", "members"])

    return run


def _confirm(percent: int):
    def run(batches):
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                p, q = (np.frombuffer(v.as_buffer(), np.uint64) for v in (x, y))
                both = len(np.intersect1d(p, q, assume_unique=True))
                keep.append(100 * both >= percent * (len(p) + len(q) - both))
            yield pa.record_batch([batch.column(0), batch.column(1)], names=["a_root", "b_root"]).filter(pa.array(keep, pa.bool_()))

    return run


def _blocks(batches):
    """Adds the block of each row of a sorted stream (key, root, n, node): rows in turn, of one region."""
    from pyspark import TaskContext

    block, last, held = TaskContext.get().partitionId() << 33, None, 0
    for batch in batches:
        out = []
        for key, n in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
            held += n + NODE_COST
            if key != last or held > BLOCK:
                block, last, held = block + 1, key, n + NODE_COST
            out.append(block)
        yield pa.record_batch([*batch.columns, pa.array(out, pa.int64())], names=["key", "root", "n", "node", "block"])


def _between(percent: int):
    """Links between classes of a tile of rows (side, root, members): each node of side 0 with all of side 1, or with all that
    follow it if there is no side 1, as far as their classes are still apart."""

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = list(batches)
        side, root = (np.concatenate([np.asarray(b.column(n)) for b in batches]) for n in ("side", "root"))
        sets = [np.frombuffer(x.as_buffer(), np.uint64) for b in batches for x in b.column("members")]
        size = np.array([len(x) for x in sets])
        start = np.cumsum(size) - size
        _, word = np.unique(np.concatenate(sets), return_inverse=True)
        mine, now, out = np.zeros(word.max() + 1, bool), root.copy(), []
        right = np.flatnonzero(side == 1)
        for i in np.flatnonzero(side == 0):
            left = right if len(right) else np.arange(i + 1, len(root))
            left = left[(now[left] != now[i]) & (100 * np.minimum(size[left], size[i]) >= percent * np.maximum(size[left], size[i]))]
            own, few = word[start[i] : start[i] + size[i]], 8
            mine[own] = True
            while len(left):  # a few first: they may join classes that the others are of
                x, left = left[:few], left[few:]
                few *= 4
                first = np.cumsum(size[x]) - size[x]
                at = np.repeat(start[x] - first, size[x]) + np.arange(size[x].sum())
                both = np.add.reduceat(mine[word[at]].astype(np.int64), first)
                for j in x[100 * both >= percent * (size[i] + size[x] - both)]:
                    if now[j] != now[i]:
                        out.append((root[i], root[j]))
                        now[now == now[j]] = now[i]
                left = left[now[left] != now[i]]
            mine[own] = False
        a, b = (np.array(x, np.int64) for x in (zip(*out, strict=True) if out else ((), ())))
        yield pa.record_batch([pa.array(a), pa.array(b)], names=["a_root", "b_root"])

    return run


class _Classes:
    """Classes of nodes as (node, root) rows of those not alone; links between classes contract them."""

    def __init__(self, scratch: Scratch):
        self.scratch, self.turn = scratch, 0
        self.roots = scratch.save(scratch.spark.createDataFrame([], "node long, root long"), "roots-0")

    def of(self, rows: DataFrame, *names: str) -> DataFrame:
        """Adds x_root for each column x of nodes."""
        for x in names:
            found = self.roots.select(F.col("node").alias(x), F.col("root").alias("_root"))
            rows = rows.join(found, x, "left").withColumn(f"{x}_root", F.coalesce("_root", x)).drop("_root")
        return rows

    def contract(self, links: DataFrame) -> None:
        """links (a_root, b_root) between classes as they are."""
        self.turn += 1
        merged = connected_components(links.toDF("u", "v"), self.scratch, f"merged-{self.turn}")
        merged = self.scratch.save(merged.toDF("root", "top"), f"merged-{self.turn}")
        moved = self.roots.join(merged, "root", "left").select("node", F.coalesce("top", "root").alias("root"))
        fresh = merged.select(F.col("root").alias("node"), F.col("top").alias("root")).join(self.roots.select("node"), "node", "left_anti")
        self.roots = self.scratch.save(moved.unionByName(fresh), f"roots-{self.turn}")


def _asked(found: DataFrame) -> DataFrame:
    """(a, b, a_root, b_root) of the ASKED best candidates of each node."""
    ways = [found.select(F.col(x).alias("node"), "a", "b", "same", "a_root", "b_root") for x in ("a", "b")]
    w = Window.partitionBy("node").orderBy(F.desc("same"), "a", "b")  # a node has few candidates in each tree
    return ways[0].union(ways[1]).withColumn("r", F.row_number().over(w)).where(F.col("r") <= ASKED).select("a", "b", "a_root", "b_root").distinct()


def near_classes(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row; doc_id is null as it came."""
    spark = docs.sparkSession
    scratch = Scratch(spark)
    texts = keyed_texts(docs)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    p = percent / 100
    least = max(0.0, p - 4.8 * (p * (1 - p) / HASHES) ** 0.5)
    signed = scratch.save(texts.mapInArrow(_sign(width), _SIGNED), "signed")
    members = signed.select("doc_id", "n_shingles", "digest")
    real = signed.where("n_shingles > 0")
    # one node for each distinct set, with one row of the table that has it
    first = real.groupBy("digest").agg(F.min(F.struct("doc_id", "rk")).alias("x")).select("digest", "x.doc_id", "x.rk")
    nodes = scratch.save(first.withColumn("node", F.monotonically_increasing_id()), "nodes")
    reps = scratch.save(
        real.select("doc_id", "rk", "digest", "sig", "keys", "n_shingles").join(nodes, ["doc_id", "rk", "digest"]).dropDuplicates(["doc_id", "rk", "digest"]).select("node", "sig", "keys", F.col("n_shingles").alias("n")), "reps"
    )

    # regions of two nodes or more, as each tree sorts them
    places = reps.select("node", F.posexplode("keys").alias("tree", "key"))
    sizes = places.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    shared = places.join(sizes, "key").select("node", "tree", "key", (F.col("n") > SMALL).alias("crowded"))
    cut = F.col("tree") * DEPTH
    turned = F.concat(F.substring("sig", cut + 1, F.lit(HASHES) - cut), F.substring("sig", F.lit(1), cut))
    rows = shared.join(reps.select("node", "sig", "n"), "node").select("key", "crowded", turned.alias("turned"), "node", "n")
    rows = scratch.save(rows, "rows")
    crowded = rows.where("crowded").select("key", "node", "n")

    # a small region lies in one range whole
    deep = [F.when(F.col("crowded"), F.col(c)) for c in ("turned", "node")]
    ordered = rows.repartitionByRange(parts, F.col("key"), *deep).sortWithinPartitions("key", "turned", "node")
    found = ordered.select("key", "crowded", "turned", "node").mapInArrow(_neighbours(least), "a long, b long, same double")
    found = scratch.save(found.groupBy("a", "b").agg(F.max("same").alias("same")), "candidates")

    def sets_of(ends: DataFrame, name: str) -> DataFrame:
        """(node, members) of distinct nodes."""
        made = texts.join(ends.join(nodes.drop("digest"), "node").hint("merge"), ["doc_id", "rk"]).dropDuplicates(["doc_id", "rk", "node"])
        return scratch.save(made.select("node", "text").mapInArrow(_sets(width), "node long, members binary"), name)

    sets = sets_of(found.select(F.col("a").alias("node")).union(found.select("b")).distinct(), "sets")

    def confirmed(pairs: DataFrame) -> DataFrame:
        x, y = (sets.select(F.col("node").alias(n), F.col("members").alias(f"{n}_set")) for n in ("a", "b"))
        return pairs.join(x, "a").join(y, "b").select("a_root", "b_root", "a_set", "b_set").mapInArrow(_confirm(percent), "a_root long, b_root long")

    # texts of one doc_id are one document
    classes = _Classes(scratch)
    same_id = scratch.save(real.select("doc_id", "digest").distinct().groupBy("doc_id").agg(F.min("digest").alias("low"), F.max("digest").alias("high")).where("low <> high").select("doc_id"), "several")
    if not same_id.isEmpty():
        held = real.join(same_id, "doc_id").select("doc_id", "digest").distinct().join(nodes.select("digest", "node"), "digest")
        tied = held.join(held.groupBy("doc_id").agg(F.min("node").alias("top")), "doc_id").where("node <> top").select("node", "top")
        classes.contract(tied)

    left = found
    for step in ("best", "rest"):
        open_ = scratch.save(classes.of(left, "a", "b").where("a_root <> b_root"), f"open-{step}")
        if open_.isEmpty():
            break
        asked = scratch.save(_asked(open_), "asked") if step == "best" else open_.select("a", "b", "a_root", "b_root")
        hits = scratch.save(confirmed(asked), f"hits-{step}")
        if not hits.isEmpty():
            classes.contract(hits.distinct())
        left = open_.select("a", "b", "same").join(asked.select("a", "b"), ["a", "b"], "left_anti")

    # larger regions of several classes are compared whole
    apart = classes.of(crowded, "node").withColumnRenamed("node_root", "root")
    mixed = apart.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low <> high").select("key")
    apart = scratch.save(apart.join(mixed, "key").select("key", "root", "n", "node"), "apart")
    if not apart.isEmpty():
        cut = apart.repartitionByRange(parts, "key", "root", "n", "node").sortWithinPartitions("key", "root", "n", "node")
        cut = scratch.save(cut.mapInArrow(_blocks, "key long, root long, n long, node long, block long"), "blocks")
        ends = [F.min("root").alias("low"), F.max("root").alias("high"), F.min("n").alias("least"), F.max("n").alias("most")]
        blocks = cut.groupBy("key", "block").agg(*ends)
        x, y = (blocks.select("key", *(F.col(c).alias(f"{s}_{c}") for c in ("block", "low", "high", "least", "most"))) for s in "xy")
        one_class = "x_low = x_high AND y_low = y_high AND x_low = y_low"
        sizes_fit = f"100 * x_most >= {percent} * y_least AND 100 * y_most >= {percent} * x_least"
        met = x.join(y, "key").where(f"x_block <= y_block AND NOT ({one_class}) AND {sizes_fit}").select("x_block", "y_block")
        tiles = scratch.save(met.withColumn("tile", F.monotonically_increasing_id()), "tiles")
        sides = tiles.select("tile", F.col("x_block").alias("block"), F.lit(0).alias("side")).union(tiles.where("x_block <> y_block").select("tile", "y_block", F.lit(1)))
        lacking = scratch.save(apart.select("node").distinct().join(sets.select("node"), "node", "left_anti"), "lacking")
        if not lacking.isEmpty():
            sets = sets.unionByName(sets_of(lacking, "sets-lacking"))
        rows = cut.select("block", "node", "root").join(sides, "block").join(sets, "node").select("tile", "side", "root", "members")
        hits = scratch.save(rows.groupBy("tile").applyInArrow(_between(percent), "a_root long, b_root long"), "hits-between")
        if not hits.isEmpty():
            classes.contract(hits.distinct())

    final = classes.of(nodes.select("node", "digest", "doc_id"), "node").select("digest", "node_root", "doc_id")
    tops = final.groupBy("node_root").agg(F.min("doc_id").alias("root"))
    by_digest = scratch.save(final.select("digest", "node_root").join(tops, "node_root").select("digest", "root"), "final")
    return (
        members.join(by_digest, "digest", "left")
        .select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("root")).otherwise(F.col("doc_id")).alias("root"))
        .select(public_id("doc_id").alias("doc_id"), "n_shingles", public_id("root").alias("component_id"), (F.col("doc_id") == F.col("root")).alias("kept"))
    )


def one_of_each(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """The rows of docs whose doc_id stands for its class; documents with an empty set all stay."""
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("key")
    kept = near_classes(docs, width, percent).where(F.col("kept")).select(key).distinct()
    return docs.select(F.struct("*").alias("row"), key).join(kept, "key", "left_semi").select("row.*")
