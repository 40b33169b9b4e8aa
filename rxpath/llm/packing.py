"""Best-fit packing of tokenized documents, in bulk-synchronous sweeps.

Documents above the capacity are cut into pieces of it. Pieces and open gaps are range-sorted by size;
sizes are integers up to the capacity, so the sorted order is that of at most `capacity` classes, each
with its count. A superstep takes the largest pieces left: all of a class go to the successor gap class
(the smallest that fits) at once; pieces that meet the same gaps are told apart by rank, the first ones
win, the gaps shrink, and the rest sweeps on. Ranks inside a class come from a distributed count, so the
outcome is a short plan of rank ranges, bounded by the capacity and not by the input, which every piece
looks up by its own rank.

Defined results: a null text is an empty one, whose document is the end id alone; rows that repeat are
packed each; an empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, bucket_count, keyed_texts, public_id, text_slices
from .tokens import ChunkMemory, kept, load_tokenizer, unsure

CAPACITY, END_ID = 2048, 0
#: Fixed value: how the word-level tokenizer cuts its lower-cased text into words.
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Chunks remembered by a worker, by default; fewer take less of its memory and more of its time.
WORD_MEMORY = 600_000


class CachedEncoder:
    """Ids of the library, by white-space chunks from memory where the words are sure, else the whole text.

    No word of the tokenizer spans white space, so a chunk's ids do not depend on its neighbours. Chunks
    met first go to the library together; a word's last token carries the word-end mark, which tells
    where its ids stop.
    """

    def __init__(self, path: str, word_memory: int = WORD_MEMORY):
        import regex

        self.library = load_tokenizer(path)
        self.cut = regex.compile(WORDS)
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        vocabulary = self.library.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        self.memory = ChunkMemory(word_memory)

    def _library_ids(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(x.ids, "<u4") for x in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn(self, chunks: list[str]) -> None:
        known = self.memory.known
        for i in range(0, len(chunks), 20_000):
            some = chunks[i : i + 20_000]
            ids = self._library_ids([" ".join(some)])[0]
            words = np.cumsum([1 if c.isalpha() else 2 if c[:-1].isalpha() else len(self.cut.findall(c)) for c in some])
            stops = np.append(0, np.flatnonzero(self.ends[ids]) + 1)
            if stops[-1] == len(ids) and len(stops) == words[-1] + 1:
                at = (4 * np.append(0, stops[words])).tolist()
                raw = ids.tobytes()
                known.update(zip(some, (raw[a:b] for a, b in zip(at[:-1], at[1:], strict=True)), strict=True))
            else:
                known.update(zip(some, (x.tobytes() for x in self._library_ids(some)), strict=True))

    def encode(self, texts: list[str]) -> list[bytes]:
        plain = [not unsure(t) and not any(s in t for s in self.special) for t in texts]
        chunks = [t.lower().split() if ok else None for t, ok in zip(texts, plain, strict=True)]
        self._learn(self.memory.fresh(set().union(*(c for c in chunks if c))))
        rest = iter(self._library_ids([t for t, ok in zip(texts, plain, strict=True) if not ok]))
        get = self.memory.known.__getitem__
        return [b"".join(map(get, c)) if c is not None else next(rest).tobytes() for c in chunks]


def _pieces(path: str, capacity: int, word_memory: int):
    def run(batches):
        coder = kept(("cached", path, word_memory), lambda: CachedEncoder(path, word_memory))
        width = 4 * capacity
        for batch in batches:
            for part in text_slices(batch):
                rows: list[list] = [[], [], [], [], [], []]
                ids, rks = part.column(0).to_pylist(), part.column(1).to_pylist()
                for doc_id, rk, x in zip(ids, rks, coder.encode(part.column(2).to_pylist()), strict=True):
                    x += END_ID.to_bytes(4, "little")
                    for i in range(0, len(x), width):
                        own = x[i : i + width]
                        for out, v in zip(rows, (doc_id, rk, i // width, i // 4, len(own) // 4, zlib.crc32(own)), strict=True):
                            out.append(v)
                kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
                yield pa.record_batch([pa.array(v, k) for v, k in zip(rows, kinds, strict=True)], names=["doc_id", "rk", "piece", "start", "length", "ids_crc32"])

    return run


def plan_packing(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, ranks, first sequence, offset): best fit, largest first, class by class."""
    gaps: dict[int, list[list[int]]] = defaultdict(list)  # gap size: runs [first sequence, sequences]
    sizes: list[int] = []  # gap sizes in use, sorted
    plan, opened = [], 0

    def put(gap: int, first: int, n: int) -> None:
        if gap and n:
            if not gaps[gap]:
                insort(sizes, gap)
            gaps[gap].append([first, n])

    for length in sorted(counts, reverse=True):
        left, rank = counts[length], 0
        while left:
            at = bisect_left(sizes, length)
            if at == len(sizes):
                per = capacity // length
                full, rest = divmod(left, per)
                for n, each in ((full, per), (1, rest)):
                    if n and each:
                        for k in range(each):
                            plan.append((length, rank, n, opened, k * length))
                            rank += n
                        put(capacity - each * length, opened, n)
                        opened += n
                break
            gap = sizes[at]
            run = gaps[gap][-1]
            n = min(left, run[1])
            plan.append((length, rank, n, run[0], capacity - gap))
            first = run[0]
            if n == run[1]:
                gaps[gap].pop()
                if not gaps[gap]:
                    sizes.pop(at)
            else:
                run[0] += n
                run[1] -= n
            put(gap - length, first, n)
            rank += n
            left -= n
    return plan


def assign_sequences(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """pieces (doc_id, rk, piece, length, …; written, not lazily computed) with sequence_id and offset."""
    spark = pieces.sparkSession
    chunks = bucket_count(pieces)
    dealt = pieces.withColumn("chunk", F.pmod(F.xxhash64("doc_id", "rk", "piece"), F.lit(chunks)))
    sizes = dealt.groupBy("length", "chunk").agg(F.count("*").alias("n"))
    before = sizes.select("length", "chunk", (F.sum("n").over(Window.partitionBy("length").orderBy("chunk")) - F.col("n")).alias("before"))
    ranked = (
        dealt.withColumn("at", F.row_number().over(Window.partitionBy("length", "chunk").orderBy("doc_id", "rk", "piece")))
        .join(before, ["length", "chunk"]).withColumn("rank", F.col("before") + F.col("at") - 1)
    )
    counts = {r["length"]: r["n"] for r in sizes.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # capacity rows at most
    plan = spark.createDataFrame(plan_packing(counts, capacity), "plan_length long, first long, n long, sequence long, offset long")
    fits = (F.col("length") == F.col("plan_length")) & (F.col("rank") >= F.col("first")) & (F.col("rank") < F.col("first") + F.col("n"))
    return ranked.join(F.broadcast(plan), fits).withColumn("sequence_id", F.col("sequence") + F.col("rank") - F.col("first")).select(*pieces.columns, "sequence_id", "offset")


def pack(docs: DataFrame, path: str, capacity: int = CAPACITY, word_memory: int = WORD_MEMORY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece."""
    scratch = Scratch(docs.sparkSession)
    pieces = scratch.save(keyed_texts(docs).mapInArrow(_pieces(path, capacity, word_memory), "doc_id long, rk long, piece int, start long, length long, ids_crc32 long"), "pieces")
    return assign_sequences(pieces, capacity).select(public_id("doc_id").alias("doc_id"), "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
