"""Vectorised word and word-window hashes over many texts at once (numpy, no loop over words)."""

from __future__ import annotations

import hashlib

import numpy as np

U = np.uint64
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[9, 10, 11, 12, 13, 32]] = True
#: Letters: ASCII ones and every byte of a longer UTF-8 sequence.
_NO_LETTER = np.ones(256, bool)
_NO_LETTER[65:91] = _NO_LETTER[97:123] = _NO_LETTER[128:] = False
#: Words above this many bytes get a cryptographic digest; shorter ones are mixed eight bytes at a time.
LONG = 64
_SEED, _STEP = U(0x9E3779B97F4A7C15), U(0xD6E8FEB86659FD93)
#: Masks that keep the first n bytes of a little-endian integer of eight.
_FIRST = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def join_hash(h: np.ndarray, part: np.ndarray) -> np.ndarray:
    """Hash of a sequence from that of its start and its next part: no sums, so no two sequences cancel out."""
    return mix(h * _STEP ^ part)


def _hash_words(raw: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    length = stop - start
    out = mix(length.astype(np.uint64) + _SEED)
    padded = np.concatenate((raw, np.zeros(8, np.uint8)))
    eight = np.ndarray(len(raw) + 1, "<u8", padded, 0, (1,))
    at = np.flatnonzero(length <= LONG)
    done = 0
    while len(at):
        left = length[at] - done
        out[at] = join_hash(out[at], eight[start[at] + done] & _FIRST[np.minimum(left, 8)])
        done += 8
        at = at[left > 8]
    for i in np.flatnonzero(length > LONG).tolist():
        out[i] = U(int.from_bytes(hashlib.blake2b(raw[start[i] : stop[i]].data, digest_size=8).digest(), "little"))
    return out


class Words:
    """Words of a run of texts: hash, length in bytes, text number and place in its text.

    A word is a run of bytes other than white space, or with `letters` a run of letters.
    """

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, lower: bool = False, letters: bool = False):
        n_docs, size = len(offsets) - 1, len(raw)
        self.n_docs = n_docs
        first = np.zeros(size + 1, bool)
        first[offsets[:-1]] = True
        solid = ~(_NO_LETTER if letters else _IS_SPACE)[raw]
        begins = solid.copy()
        begins[1:] &= ~solid[:-1] | first[1:size]
        self.solid = solid.copy()
        ends = solid
        ends[:-1] &= begins[1:] | ~solid[1:]
        self.start = np.flatnonzero(begins)
        self.stop = np.flatnonzero(ends) + 1
        self.doc = np.searchsorted(offsets, self.start, side="right") - 1
        self.count = np.bincount(self.doc, minlength=n_docs) if len(self.doc) else np.zeros(n_docs, np.int64)
        self.begin = np.concatenate(([0], np.cumsum(self.count)))
        self.place = np.arange(len(self.start)) - self.begin[self.doc]
        self.raw = np.ascontiguousarray(_LOWER[raw] if lower else raw)
        self.hash = _hash_words(self.raw, self.start, self.stop)

    def windows(self, at: np.ndarray, width: int) -> np.ndarray:
        """Hash of `width` words from each word index in `at`; all lie within one text."""
        h = np.full(len(at), U(width))
        for i in range(width):
            h = join_hash(h, self.hash[at + i])
        return h

    def digests(self, at: np.ndarray, width: int) -> np.ndarray:
        """16-byte cryptographic digests, as rows of two integers, of the words themselves, one space between them."""
        length = self.stop - self.start
        ends = np.cumsum(length + 1)
        begins = ends - length - 1
        line = np.full(int(ends[-1]) if len(ends) else 0, 32, np.uint8)
        inner = np.ones(len(line), bool)
        inner[ends - 1] = False
        line[inner] = self.raw[self.solid]
        view, blake = memoryview(line.tobytes()), hashlib.blake2b
        found = [blake(view[a:b], digest_size=16).digest() for a, b in zip(begins[at].tolist(), (ends[at + width - 1] - 1).tolist(), strict=True)]
        return np.frombuffer(b"".join(found), np.uint64).reshape(-1, 2)
