"""Tokenizer files and per-worker word caches. Paths are parameters; nothing is copied or trained."""

from __future__ import annotations

import json
import os
import re
import sys
import types

#: Characters on which pattern libraries may differ: rare separators, and all beyond the Latin blocks.
UNSURE = re.compile("[\x1c-\x1f\x85ɐ-\U0010ffff]")


def unsure(text: str) -> bool:
    """Whether UNSURE occurs in the text."""
    if text.isascii():
        return "\x1c" in text or "\x1d" in text or "\x1e" in text or "\x1f" in text
    return UNSURE.search(text) is not None


def worker_store() -> dict:
    """A dictionary that lives as long as the Python worker."""
    return sys.modules.setdefault("_rx_worker_store", types.ModuleType("_rx_worker_store")).__dict__


def forget() -> None:
    """Frees what earlier tasks of other operators kept in this worker."""
    store = worker_store()
    for key in [k for k in store if isinstance(k, tuple)]:
        del store[key]


def kept(key: tuple, make):
    store = worker_store()
    if key not in store:
        store[key] = make()
    return store[key]


def load_tokenizer(path: str):
    """The library's tokenizer, truncation and padding off, one thread for each worker."""
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.no_truncation()
    t.no_padding()
    return t


def byte_alphabet() -> dict[str, int]:
    """The printable character that stands for each byte in byte-level vocabularies, and back."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def vocabulary(path: str) -> tuple[dict[bytes, int], list[tuple[bytes, bytes]], dict[str, int]]:
    """(token bytes to id, merges in order, special strings) of a byte-level tokenizer file."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    back = byte_alphabet()
    raw = lambda s: bytes(back[c] for c in s)
    special = {t["content"]: t["id"] for t in spec["added_tokens"]}
    ids = {raw(s): i for s, i in spec["model"]["vocab"].items() if s not in special}
    pairs = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
    return ids, [(raw(a), raw(b)) for a, b in pairs], special


class ChunkMemory:
    """Ids of text chunks met before, within a bound. Chunks met in one slice only make room first."""

    def __init__(self, most: int):
        self.most = most
        self.known: dict[str, bytes] = {}
        self.once: set[str] = set()

    def fresh(self, chunks: set[str]) -> list[str]:
        """The chunks not in memory; call it with all chunks of a slice, then add what it returns."""
        if len(self.known) > self.most:
            for c in self.once:
                del self.known[c]
            self.once.clear()
            if 2 * len(self.known) > self.most:
                self.known.clear()
        self.once -= chunks
        out = list(chunks.difference(self.known))
        self.once.update(out)
        return out
