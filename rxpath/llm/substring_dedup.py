"""Exact removal of repeated word passages, by difference-cover anchors.

Positions of each document are taken modulo a period; anchors (short word windows) are hashed only
at positions whose residue lies in a difference cover. Any two equal passages of `window` words then
share an anchor at the same distance from their starts, so an anchor that occurs once anywhere rules
out every passage around it. Passages around repeated anchors are extended to the full width and compared
by 128-bit cryptographic digests of their words; all but the earliest start are repeats. Anchor hashes only
choose what is compared.

Defined results: a null text has no words; a null doc_id sorts before all others and stays null; a
document below `window` words loses none; rows that repeat doc_id and text get the same result, none
of them counting as earlier than the other; an empty table gives an empty result; extra columns are
not read.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NULL_ID, Scratch, bucket_count, keyed_texts, public_id, string_parts, text_slices
from .packed import ENTRY, PASS, SCHEMA, deal, runs, to_batch, unpack
from .wordhash import Words

#: A perfect difference set; every residue modulo the period is a difference of two of these.
PERIOD, COVER = 13, (0, 1, 3, 9)

_ANCHOR = [np.dtype("<u8"), np.dtype("<i8"), np.dtype("<i8"), np.dtype("<u4"), np.dtype("u1")]
_PASSAGE = [np.dtype("<u8"), np.dtype("<u8"), np.dtype("<i8"), np.dtype("<i8"), np.dtype("<u4")]
_PLACE = [np.dtype("<i8"), np.dtype("<i8"), np.dtype("<u4")]
_POSITIONS = "doc_id long, rk long, at binary"


def _keys(batch) -> tuple[np.ndarray, np.ndarray]:
    return tuple(np.asarray(batch.column(i)).astype(np.int64) for i in (0, 1))


def _anchors(window: int, buckets: int):
    width = window + 1 - PERIOD

    def run(batches):
        for batch in batches:
            for part in text_slices(batch):
                ids, rks = _keys(part)
                w = Words(*string_parts(part.column(2)))
                fit = np.isin(w.place % PERIOD, COVER)
                fit &= (w.place + width <= w.count[w.doc]) & (w.count[w.doc] >= window)
                at = np.flatnonzero(fit)
                h = w.windows(at, width)
                order = np.argsort(h, kind="stable")
                h, at = h[order], at[order]
                cut = runs(h)
                size = np.diff(cut)
                many = np.repeat(size > 1, size)
                first = cut[:-1]
                where = w.doc[at]
                place = w.place[at].astype(np.uint32)
                rows = deal(
                    (h[first] % np.uint64(buckets)).astype(np.int64),
                    [h[first], ids[where[first]], rks[where[first]], place[first], (size > 1).astype(np.uint8)],
                    ENTRY,
                )
                seen = where[many]
                rows += deal(ids[seen] % buckets, [ids[seen], rks[seen], place[many]], PASS)
                yield to_batch(rows)

    return run


def _positions(ids, rks, at) -> pa.RecordBatch:
    """One row for each document: its places as packed integers."""
    order = np.lexsort((at, rks, ids))
    ids, rks, at = ids[order], rks[order], at[order].astype(np.uint32)
    cut = runs(ids, rks)
    pairs = list(zip(cut[:-1], cut[1:], strict=True))
    return pa.record_batch(
        [pa.array(ids[cut[:-1]], pa.int64()), pa.array(rks[cut[:-1]], pa.int64()), pa.array([at[a:b].tobytes() for a, b in pairs], pa.binary())],
        names=["doc_id", "rk", "at"],
    )


def _split(table: pa.Table) -> tuple[list[bytes], list[bytes]]:
    kinds, bodies = table.column("kind").to_pylist(), table.column("body").to_pylist()
    return [b for k, b in zip(kinds, bodies, strict=True) if k == ENTRY], [b for k, b in zip(kinds, bodies, strict=True) if k == PASS]


def _reply(found: list[list[np.ndarray]], buckets: int) -> pa.Table:
    """Places on their way back to the documents, packed by buckets of documents."""
    ids, rks, at = (np.concatenate(x) for x in zip(*found, strict=True))
    return pa.Table.from_batches([to_batch(deal(ids % buckets, [ids, rks, at.astype(np.uint32)], ENTRY))])


def _by_document(table: pa.Table) -> pa.Table:
    """The places of each document of one bucket."""
    return pa.Table.from_batches([_positions(*unpack(table.column("body").to_pylist(), _PLACE))])


def _repeated_anchors(table: pa.Table, buckets: int) -> pa.Table:
    entries, passed = _split(table)
    h, ids, rks, at, more = unpack(entries, _ANCHOR)
    order = np.argsort(h, kind="stable")
    cut = runs(h[order])
    many = np.repeat(np.diff(cut) > 1, np.diff(cut))
    keep = order[many & (more[order] == 0)]
    return _reply([[ids[keep], rks[keep], at[keep]], unpack(passed, _PLACE)], buckets)


def _passages(window: int, buckets: int):
    """Hashes the passages around repeated anchors; only the earliest of equal ones goes on as an entry."""
    reach = window - (window + 1 - PERIOD)

    def run(batches):
        for batch in batches:
            for part in text_slices(batch):
                ids, rks = _keys(part)
                w = Words(*string_parts(part.column(2)))
                n = len(w.hash)
                edge = np.zeros(n + 1, np.int64)
                for i, body in enumerate(part.column(3).to_pylist()):
                    at = np.frombuffer(body, np.uint32).astype(np.int64)
                    low, high = np.maximum(at - reach, 0), np.minimum(at, w.count[i] - window)
                    fine = low <= high
                    np.add.at(edge, w.begin[i] + low[fine], 1)
                    np.add.at(edge, w.begin[i] + high[fine] + 1, -1)
                at = np.flatnonzero(np.cumsum(edge[:-1]) > 0)
                h, g = w.digests(at, window).T
                where, place = w.doc[at], w.place[at].astype(np.uint32)
                order = np.lexsort((place, rks[where], ids[where], g, h))
                h, g, where, place = h[order], g[order], where[order], place[order]
                cut = runs(h, g)
                first = np.zeros(len(h), bool)
                first[cut[:-1]] = True
                # equal (doc_id, place) as the first: the same document again, not a repeat
                lead = np.repeat(cut[:-1], np.diff(cut))
                first |= (ids[where] == ids[where[lead]]) & (place == place[lead])
                own = where[first]
                rows = deal((h[first] % np.uint64(buckets)).astype(np.int64), [h[first], g[first], ids[own], rks[own], place[first]], ENTRY)
                own = where[~first]
                rows += deal(ids[own] % buckets, [ids[own], rks[own], place[~first]], PASS)
                yield to_batch(rows)

    return run


def _later_passages(table: pa.Table, buckets: int) -> pa.Table:
    entries, passed = _split(table)
    h, g, ids, rks, at = unpack(entries, _PASSAGE)
    order = np.lexsort((at, ids, g, h))
    h, g, ids, rks, at = (x[order] for x in (h, g, ids, rks, at))
    cut = runs(h, g)
    lead = np.repeat(cut[:-1], np.diff(cut))
    late = (ids != ids[lead]) | (at != at[lead])
    return _reply([[ids[late], rks[late], at[late]], unpack(passed, _PLACE)], buckets)


def _whole(batches):
    """Word count and digest of documents that lose nothing."""
    for batch in batches:
        ids, rks = batch.column(0), batch.column(1)
        words = [x.encode().split() for x in batch.column(2).to_pylist()]
        yield pa.record_batch(
            [ids, rks, pa.array([len(x) for x in words], pa.int64()), pa.array([hashlib.sha256(b" ".join(x)).hexdigest() for x in words])],
            names=["doc_id", "rk", "n_words", "whole_sha256"],
        )


def _cut(window: int):
    """Takes the words of repeated passages out of a text."""

    def run(batches):
        for batch in batches:
            removed, texts = [], []
            for text, body in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                words = text.encode().split()
                edge = np.zeros(len(words) + 1, np.int64)
                at = np.unique(np.frombuffer(body, np.uint32).astype(np.int64))
                edge[at] += 1
                np.add.at(edge, at + window, -1)
                gone = np.cumsum(edge[:-1]) > 0
                removed.append(int(gone.sum()))
                texts.append(b" ".join(x for x, y in zip(words, gone.tolist(), strict=True) if not y).decode())
            yield pa.record_batch(
                [batch.column(0), batch.column(1), pa.array(removed, pa.int64()), pa.array(texts, pa.string())],
                names=["doc_id", "rk", "n_removed", "kept_text"],
            )

    return run


def repeated_passages(docs: DataFrame, window: int = 20, scratch: Scratch | None = None) -> DataFrame:
    """(doc_id, rk, n_removed, kept_text) of the documents that lose words."""
    if window < PERIOD:
        raise ValueError(f"window must have {PERIOD} words at least")
    scratch = scratch or Scratch(docs.sparkSession)
    texts = keyed_texts(docs)
    buckets = bucket_count(docs)

    def meet(packed: DataFrame, match) -> DataFrame:
        """Entries meet by hash; the places found go back by document."""
        replies = packed.groupBy("bucket").applyInArrow(lambda table: match(table, buckets), SCHEMA)
        return replies.groupBy("bucket").applyInArrow(_by_document, _POSITIONS)

    anchors = meet(texts.mapInArrow(_anchors(window, buckets), SCHEMA), _repeated_anchors)
    near = scratch.save(texts.join(anchors.hint("merge"), ["doc_id", "rk"]).select("doc_id", "rk", "text", "at"), "near")
    late = meet(near.mapInArrow(_passages(window, buckets), SCHEMA), _later_passages)
    return (
        near.drop("at").dropDuplicates(["doc_id", "rk"]).join(late.hint("merge"), ["doc_id", "rk"])
        .select("doc_id", "rk", "text", "at")
        .mapInArrow(_cut(window), "doc_id long, rk long, n_removed long, kept_text string")
    )


def remove_repeats(docs: DataFrame, window: int = 20) -> DataFrame:
    """docs with `text` less its repeated passages (white space there becomes single spaces); other texts as they are."""
    cut = repeated_passages(docs, window).select("doc_id", "rk", "kept_text")
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    whole = docs.select(F.struct("*").alias("row"), F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc_id"), F.xxhash64(text).alias("rk"))
    fresh = lambda c: F.coalesce("kept_text", "row.text").alias("text") if c == "text" else F.col(f"row.`{c}`")
    return whole.join(cut, ["doc_id", "rk"], "left").select(*[fresh(c) for c in docs.columns])


def substring_report(docs: DataFrame, window: int = 20) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 for every row of docs."""
    cut = repeated_passages(docs, window).select("doc_id", "rk", "n_removed", F.sha2("kept_text", 256).alias("cut_sha256"))
    whole = keyed_texts(docs).mapInArrow(_whole, "doc_id long, rk long, n_words long, whole_sha256 string")
    return whole.join(cut, ["doc_id", "rk"], "left").select(
        public_id("doc_id").alias("doc_id"),
        "n_words",
        F.coalesce("n_removed", F.lit(0).cast("long")).alias("n_removed"),
        F.coalesce("cut_sha256", "whole_sha256").alias("kept_sha256"),
    )
