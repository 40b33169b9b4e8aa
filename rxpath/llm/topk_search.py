"""Exact top-k inner-product search by a three-phase uniform threshold.

The components of a vector are cut into slices; the score of a candidate is the sum of its slice
scores, so each slice of each block of candidates is a score list of its own.

1. Every block gathers, for each query, the k best of each slice list, resolves their whole scores
   and reports the k best: the k-th best report over all blocks is a score the answer cannot fall below.
2. That cutoff goes back to all blocks, divided evenly over the slices. A candidate below its share in
   every slice list cannot reach the cutoff; the others are sufficient.
3. Of these, a candidate whose slice scores so far plus the best of each list not yet looked at stay below
   the cutoff goes too; the few that are left are resolved exactly and the k best are kept.

Queries and candidates meet in a grid of (query group, candidate block) cells of fixed size, so memory
does not grow with the input, and the rows sent grow with cells, not with pairs.

Defined results: vectors that are null, or hold null or non-finite components, take no part, nor do
rows without vec_id; rows that repeat a vec_id count as one, with the smallest vector; only vectors of
one length are compared; ties go to the smaller vec_id; fewer than k candidates are all returned; an
empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch

GROUP_ROWS, BLOCK_ROWS, SLICES = 4096, 8192, 4
#: Lists that one merge holds.
FAN = 64


def integer_vectors(df: DataFrame, id_col: str, vec_col: str, scale: float) -> DataFrame:
    """(id, v array<bigint>) with v = floor(scale * component) of whole, finite vectors."""
    vec = F.col(vec_col).cast("array<double>")
    whole = F.forall(vec, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    return (
        df.where(F.col(id_col).isNotNull() & vec.isNotNull() & whole)
        .select(F.col(id_col).cast("long").alias("id"), F.transform(vec, lambda x: F.floor(F.lit(scale) * x)).alias("v"))
        .groupBy("id").agg(F.min("v").alias("v"))
    )


def _matrix(table: pa.Table, name: str) -> np.ndarray:
    rows = table.num_rows
    flat = table.column(name).combine_chunks()
    return np.asarray(flat.flatten() if isinstance(flat, pa.Array) else flat).astype(np.int64).reshape(rows, -1)


def _exact_type(q: np.ndarray, c: np.ndarray):
    """The narrowest type in which every partial sum of the products is exact."""
    top = (float(np.abs(q).max(initial=0)) + 1) * (float(np.abs(c).max(initial=0)) + 1) * max(1, q.shape[1])
    return np.float32 if top < 2**24 else np.float64 if top < 2**53 else np.int64


def _slice_scores(q: np.ndarray, c: np.ndarray) -> list[np.ndarray]:
    cuts = np.linspace(0, q.shape[1], min(SLICES, max(1, q.shape[1])) + 1).astype(int)
    return [q[:, a:b] @ c[:, a:b].T for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def _cells(table: pa.Table):
    """Query rows 256 at a time against the candidates of the cell, ids ascending."""
    side = np.asarray(table.column("side"))
    ids = np.asarray(table.column("id")).astype(np.int64)
    v = _matrix(table, "v")
    c_rows, q_rows = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    if not len(c_rows) or not len(q_rows):
        return
    c_rows = c_rows[np.argsort(ids[c_rows], kind="stable")]
    kind = _exact_type(v[q_rows], v[c_rows])
    c, c_ids = v[c_rows].astype(kind), ids[c_rows]
    cut = np.asarray(table.column("cutoff").fill_null(0)).astype(np.int64) if "cutoff" in table.column_names else None
    known = np.asarray(table.column("cutoff").is_valid()) if cut is not None else None
    for a in range(0, len(q_rows), 256):
        rows = q_rows[a : a + 256]
        parts = _slice_scores(v[rows].astype(kind), c)
        own = np.searchsorted(c_ids, ids[rows])
        hit = (own < len(c_ids)) & (c_ids[np.minimum(own, len(c_ids) - 1)] == ids[rows])
        yield rows, ids[rows], parts, c_ids, np.where(hit, own, -1), (cut[rows], known[rows]) if cut is not None else None


def _gather(k: int):
    """Phase 1: for each query of the cell, the k best whole scores among the heads of its slice lists."""

    def run(table: pa.Table) -> pa.Table:
        out_id, out_scores = [], []
        for _, qids, parts, c_ids, own, _ in _cells(table):
            n = len(c_ids)
            take = min(k + 1, n)
            for i, qid in enumerate(qids.tolist()):
                heads = np.unique(np.concatenate([np.argpartition(p[i], n - take)[n - take :] for p in parts]))
                heads = heads[heads != own[i]]
                best = np.sort(whole_scores(parts, i, heads))[::-1][:k]
                out_id.append(qid)
                out_scores.append(best.tolist())
        return pa.table({"id": pa.array(out_id, pa.int64()), "scores": pa.array(out_scores, pa.list_(pa.int64()))})

    return run


def whole_scores(parts: list[np.ndarray], i: int, at: np.ndarray) -> np.ndarray:
    """Whole scores of the candidates at, for query row i."""
    return sum((p[i, at] for p in parts[1:]), parts[0][i, at]).astype(np.int64)


def sufficient(parts: list[np.ndarray], i: int, cut: int) -> np.ndarray:
    """Phases 2 and 3 for query row i: the candidates at their share of the cutoff in some list whose upper bound reaches
    it. The bound takes the lists in turn, so entries leave before their other slices are looked at."""
    share = cut / len(parts)
    at = np.flatnonzero(np.logical_or.reduce([p[i] >= share for p in parts]))
    slack = 1e-9 * (1 + abs(float(cut)))
    tops = [float(p[i].max()) for p in parts]
    known, rest = np.zeros(len(at)), sum(tops)
    for p, top in zip(parts, tops, strict=True):
        known, rest = known + p[i, at], rest - top
        fine = known + rest >= cut - slack
        at, known = at[fine], known[fine]
    return at


def _resolve(k: int):
    """The sufficient entries of each query of the cell, scored exactly; without a cutoff all are sufficient."""

    def run(table: pa.Table) -> pa.Table:
        out: list[list] = [[], [], []]
        for _, qids, parts, c_ids, own, (cut, known) in _cells(table):
            for i, qid in enumerate(qids.tolist()):
                enough = sufficient(parts, i, int(cut[i])) if known[i] else np.arange(len(c_ids))
                enough = enough[enough != own[i]]
                score = whole_scores(parts, i, enough)
                best = np.lexsort((c_ids[enough], -score))[:k]
                out[0] += [qid] * len(best)
                out[1] += c_ids[enough[best]].tolist()
                out[2] += score[best].tolist()
        return pa.table({n: pa.array(x, pa.int64()) for n, x in zip(("query_id", "vec_id", "score"), out, strict=True)})

    return run


def _grid(queries: DataFrame, vectors: DataFrame, groups: int, blocks: int) -> DataFrame:
    """Both sides dealt to the cells: side 0 candidates to every query group, side 1 queries to every block."""
    to = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    at = lambda n: F.pmod(F.xxhash64("id"), F.lit(n)).cast("int")
    c = vectors.select(F.lit(0).alias("side"), at(blocks).alias("block"), to(groups).alias("group"), "id", "v")
    q = queries.select(F.lit(1).alias("side"), at(groups).alias("group"), to(blocks).alias("block"), *[x for x in queries.columns])
    return c.unionByName(q, allowMissingColumns=True).withColumn("dim", F.size("v"))


def _with_block(match):
    """Adds the number of the block that a cell belongs to."""

    def run(table: pa.Table) -> pa.Table:
        out = match(table)
        return out.append_column("block", pa.array([table.column("block")[0].as_py()] * out.num_rows, pa.int32()))

    return run


def _merged(lists: DataFrame, key: str, blocks: int, k: int) -> DataFrame:
    """(key, best): the k first of the sorted arrays best of all blocks (key, block, best), by a tree of merges."""
    top = F.slice(F.array_sort(F.flatten(F.collect_list("best"))), 1, k).alias("best")
    while blocks > FAN:
        blocks = -(-blocks // FAN)
        lists = lists.groupBy(key, F.floor(F.col("block") / FAN).cast("int").alias("block")).agg(top)
    return lists.groupBy(key).agg(top)


def exact_topk(df: DataFrame, is_query, k: int = 20, id_col: str = "vec_id", vec_col: str = "embedding", scale: float = 64.0) -> DataFrame:
    """The k best candidates of every query row: query_id, rank (from 1), vec_id, score. is_query: a condition on `id`."""
    scratch = Scratch(df.sparkSession)
    vectors = scratch.save(integer_vectors(df, id_col, vec_col, scale), "vectors")
    total = vectors.count()
    queries = vectors.where(is_query)
    groups, blocks = max(1, -(-queries.count() // GROUP_ROWS)), max(1, -(-total // BLOCK_ROWS))
    cells = ["group", "block", "dim"]
    heads = _grid(queries, vectors, groups, blocks).groupBy(*cells).applyInArrow(_with_block(_gather(k)), "id long, scores array<long>, block int")
    heads = heads.select("id", "block", F.transform("scores", lambda x: -x).alias("best"))
    cutoff = _merged(heads, "id", blocks, k).select("id", (-F.get("best", F.lit(k - 1))).alias("cutoff"))
    known = queries.join(cutoff, "id", "left")
    found = _grid(known, vectors, groups, blocks).groupBy(*cells).applyInArrow(_with_block(_resolve(k)), "query_id long, vec_id long, score long, block int")
    entry = F.struct((-F.col("score")).alias("neg"), "vec_id", "score")
    lists = found.groupBy("query_id", "block").agg(F.collect_list(entry).alias("best"))  # k of a block at most
    return (
        _merged(lists, "query_id", blocks, k)
        .select("query_id", F.posexplode("best").alias("pos", "x"))
        .select("query_id", (F.col("pos") + 1).cast("int").alias("rank"), "x.vec_id", "x.score")
    )
