"""Byte-pair encoding by a depth-first walk over the trie of distinct words, and decoding.

The state of a trie node is the last token of the encoding of its prefix: the one token that ends
there and that byte-pair merging leaves apart from the last token before it. A child's state follows
from its ancestors' alone, so a prefix shared by many words is worked out once. Distinct words in
byte order are that trie in depth-first order: each keeps the states up to the prefix it shares with the
word before it and goes on from there.

Defined results: a null text is an empty one and has no tokens; special strings inside a text are
their tokens, as the library has it; rows that repeat are encoded each; an empty table gives an empty
result; extra columns are not read.
"""

from __future__ import annotations

import hashlib
import struct

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_slices
from .tokens import ChunkMemory, kept, load_tokenizer, unsure, vocabulary

#: Fixed value: how the byte-level tokenizer cuts a text into words.
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Chunks and token pairs remembered by a worker.
WORD_MEMORY, PAIR_MEMORY = 700_000, 300_000
#: A space beside other white space: there words may span more than one of them.
CROWDED = ("  ", *(x for c in "\t\n\v\f\r\xa0" for x in (f" {c}", f"{c} ")))


class TrieEncoder:
    def __init__(self, path: str):
        import regex

        self.ids, merges, self.special = vocabulary(path)
        self.rank = {pair: i for i, pair in enumerate(merges)}
        self.halves = {a + b: (i, (a, b)) for i, (a, b) in reversed(list(enumerate(merges)))}
        self.spines: tuple[dict, dict] = ({}, {})
        self.packed = {t: struct.pack("<I", i) for t, i in self.ids.items()}
        self.longest = max(map(len, self.ids))
        self.cut = regex.compile(WORDS)
        self.cut_special = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.library = load_tokenizer(path).pre_tokenizer
        self.token = {i: b for b, i in self.ids.items()} | {i: s.encode() for s, i in self.special.items()}
        self.memory = ChunkMemory(WORD_MEMORY)
        self.apart: dict[tuple[bytes, bytes], bool] = {}

    def edges(self, token: bytes, side: int) -> list[tuple[bytes, int]]:
        """The tokens that stand at one edge while `token` is being merged, each with the rank at which it ends."""
        spine, ends = self.spines[side], []
        if (found := spine.get(token)) is None:
            part, until = token, len(self.rank)
            while True:
                ends.append((part, until))
                if part not in self.halves:
                    break
                until, pair = self.halves[part]
                part = pair[side]
            found = spine[token] = ends
        return found

    def stay_apart(self, a: bytes, b: bytes) -> bool:
        """Whether merging a + b leaves these two: no merge across comes before one edge has moved on.

        Of equal merges the leftmost goes first: one inside a before one across, that before one inside b.
        """
        key = (a, b)
        if (found := self.apart.get(key)) is None:
            if len(self.apart) >= PAIR_MEMORY:
                self.apart.clear()
            rank, found = self.rank, True
            for x, x_until in self.edges(a, 1):
                for y, y_until in self.edges(b, 0):
                    r = rank.get((x, y))
                    if r is not None and r < x_until and r <= y_until:
                        found = False
            self.apart[key] = found
        return found

    def walk(self, words: list[bytes]) -> dict[bytes, bytes]:
        """The ids of distinct words: sorted, they are the trie in depth-first order."""
        ids, longest, stay, out = self.packed, self.longest, self.stay_apart, {}
        last: list[bytes] = [b""]
        before = b""
        for word in sorted(words):
            shared, most = 0, min(len(before), len(word))
            while shared < most and before[shared] == word[shared]:
                shared += 1
            del last[shared + 1 :]
            for end in range(shared + 1, len(word) + 1):
                for start in range(max(0, end - longest), end):
                    token = word[start:end]
                    if token in ids and (not start or stay(last[start], token)):
                        last.append(token)
                        break
            tokens, end = [], len(word)
            while end:
                token = last[end]
                tokens.append(ids[token])
                end -= len(token)
            tokens.reverse()
            out[word] = b"".join(tokens)
            before = word
        return out

    def words(self, text: str) -> list[str]:
        if unsure(text):
            return [text[a:b] for _, (a, b) in self.library.pre_tokenize_str(text)]
        return self.cut.findall(text)

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text, little-endian unsigned 32-bit.

        Where every space stands alone, words never span the start of a space: such texts are cut at
        spaces, and what follows a space is looked up in memory as a whole.
        """
        plan = []  # for each text: special ids, word lists, and chunk lists that follow a space
        for text in texts:
            pieces = self.cut_special.split(text) if any(s in text for s in self.special) else [text]
            own = []
            for p in pieces:
                if p in self.special:
                    own.append((0, struct.pack("<I", self.special[p])))
                elif unsure(p) or any(x in p for x in CROWDED):
                    own.append((1, [w.encode() for w in self.words(p)]))
                else:
                    first, *rest = p.split(" ")
                    own.append((1, [w.encode() for w in self.words(first)]))
                    own.append((2, rest))
            plan.append(own)
        fresh = self.memory.fresh(set().union(*(x for own in plan for kind, x in own if kind == 2)))
        parts = {c: [f" {c}".encode()] if c.isalpha() else [w.encode() for w in self.cut.findall(" " + c)] for c in fresh}
        words = {w for ws in parts.values() for w in ws}.union(*(x for own in plan for kind, x in own if kind == 1))
        by_word = self.walk(list(words)).__getitem__
        for c, ws in parts.items():
            self.memory.known[c] = b"".join(map(by_word, ws))
        by_chunk = self.memory.known.__getitem__
        one = lambda kind, x: x if kind == 0 else b"".join(map(by_word if kind == 1 else by_chunk, x))
        return [b"".join(one(*x) for x in own) for own in plan]

    def decode(self, ids: bytes) -> str:
        return b"".join(map(self.token.__getitem__, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


def _encoded(path: str, with_ids: bool):
    def run(batches):
        coder = kept(("trie", path), lambda: TrieEncoder(path))
        for batch in batches:
            for part in text_slices(batch, max_bytes=4 << 20):
                ids = coder.encode(part.column(1).to_pylist())
                out = [part.column(0), pa.array([len(x) // 4 for x in ids], pa.int64())]
                names = ["doc_id", "n_tokens"]
                if with_ids:
                    out.append(pa.array([np.frombuffer(x, "<u4").astype(np.int32) for x in ids], pa.list_(pa.int32())))
                    names.append("ids")
                else:
                    out.append(pa.array([hashlib.sha256(x).hexdigest() for x in ids]))
                    out.append(pa.array([hashlib.sha256(coder.decode(x).encode()).hexdigest() for x in ids]))
                    names += ["ids_sha256", "decoded_sha256"]
                yield pa.record_batch(out, names=names)

    return run


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


def encode(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, ids of every row."""
    return _texts(docs).mapInArrow(_encoded(path, True), "doc_id long, n_tokens long, ids array<int>")


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id, text of every row of (doc_id, ids); null ids give a null text."""

    def run(batches):
        coder = kept(("trie", path), lambda: TrieEncoder(path))
        for batch in batches:
            texts = [None if x is None else coder.decode(np.array(x, "<u4").tobytes()) for x in batch.column(1).to_pylist()]
            yield pa.record_batch([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long").alias("doc_id"), "ids").mapInArrow(run, "doc_id long, text string")


def round_trip(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every row."""
    return _texts(docs).mapInArrow(_encoded(path, False), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
