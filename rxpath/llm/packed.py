"""Hash entries shuffled as packed arrays: one row holds all entries of an Arrow slice for one bucket."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

ENTRY, PASS = 0, 1


def deal(bucket: np.ndarray, columns: list[np.ndarray], kind: int):
    """Rows (bucket, kind, body): the entries of each bucket, column after column."""
    if not len(bucket):
        return []
    order = np.argsort(bucket, kind="stable")
    bucket, columns = bucket[order], [c[order] for c in columns]
    cuts = np.concatenate(([0], np.flatnonzero(np.diff(bucket)) + 1, [len(bucket)]))
    return [
        (int(bucket[a]), kind, b"".join(np.ascontiguousarray(c[a:b]).tobytes() for c in columns))
        for a, b in zip(cuts[:-1], cuts[1:], strict=True)
    ]


def to_batch(rows: list[tuple]) -> pa.RecordBatch:
    bucket, kind, body = zip(*rows, strict=True) if rows else ((), (), ())
    return pa.record_batch(
        [pa.array(bucket, pa.int64()), pa.array(kind, pa.int32()), pa.array(body, pa.binary())],
        names=["bucket", "kind", "body"],
    )


SCHEMA = "bucket long, kind int, body binary"


def unpack(bodies: list[bytes], dtypes: list[np.dtype]) -> list[np.ndarray]:
    """The columns of all bodies, one after another."""
    width = sum(d.itemsize for d in dtypes)
    parts: list[list[np.ndarray]] = [[] for _ in dtypes]
    for body in bodies:
        n, at = len(body) // width, 0
        for i, d in enumerate(dtypes):
            parts[i].append(np.frombuffer(body, d, n, at))
            at += n * d.itemsize
    return [np.concatenate(p) if p else np.zeros(0, d) for p, d in zip(parts, dtypes, strict=True)]


def runs(*sorted_columns: np.ndarray) -> np.ndarray:
    """Starts of the runs of equal rows, and the end."""
    n = len(sorted_columns[0])
    if not n:
        return np.zeros(1, np.int64)
    new = np.zeros(n, bool)
    new[0] = True
    for c in sorted_columns:
        new[1:] |= c[1:] != c[:-1]
    return np.append(np.flatnonzero(new), n)
