"""Shared plumbing: scratch tables in the cluster's shared folder, Arrow slicing, bucket counts."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Stands for a null doc_id inside the operators; it sorts before every real one.
NULL_ID = -(2**63)
#: White space of the word rules: space and the control characters tab to carriage return.
SPACE_CLASS = r"[\x20\x09-\x0D]+"

#: Spark's setting under which a job's shuffle files go when the job ends; it may be set at any time.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_local_dirs: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor sees. A local master without the setting gets one of its own."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _local_dirs:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        _local_dirs[app] = tempfile.mkdtemp(prefix="rxpath-")
        atexit.register(shutil.rmtree, _local_dirs[app], True)
    return f"file://{_local_dirs[app]}"


class Scratch:
    """Tables written once to the shared folder: they cut lineage and survive lost executors.

    Readers take the written files, so the shuffle files of the writing job go with its end.
    """

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/scratch-{uuid.uuid4().hex}"
        self.paths: dict[str, str] = {}

    def save(self, df: DataFrame, name: str, codec: str = "zstd") -> DataFrame:
        path = f"{self.root}/{name}"
        before = self.spark.conf.get(_CLEANUP, None)
        self.spark.conf.set(_CLEANUP, "true")
        try:
            df.write.option("compression", codec).parquet(path)
        finally:
            self.spark.conf.unset(_CLEANUP) if before is None else self.spark.conf.set(_CLEANUP, before)
        self.paths[name] = path
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        """Removes tables that no unread result depends on."""
        jvm = self.spark.sparkContext._jvm
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(self.paths.pop(name))
            path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def plan_bytes(df: DataFrame) -> int | None:
    """Catalyst's size of the input, known without running anything (None: unknown)."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return size if size < 2**60 else None


def bucket_count(df: DataFrame, bytes_each: int = 4 << 20) -> int:
    """Buckets that grow with the input, so that one bucket stays small at any size."""
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return max(parts, (plan_bytes(df) or 0) // bytes_each, 1)


def frequent_keys(df: DataFrame, key: str, most: int = 256, counters: int = 4096) -> DataFrame:
    """(key) of the binary keys that a summary of fixed size finds in more than one of `most` rows, and a few others; `most` rows at most."""
    found = df.agg(F.expr(f"approx_top_k(hex({key}), {most}, {counters})").alias("x")).select(F.explode("x").alias("x"))
    return found.where("x.count >= 64").select(F.unhex("x.item").alias(key))


def keyed_texts(docs: DataFrame) -> DataFrame:
    """(doc_id, rk, text) with null ids and texts replaced; rk tells rows of one doc_id apart."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(
        F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc_id"),
        F.xxhash64(text).alias("rk"),
        text.alias("text"),
    )


def public_id(name: str):
    """The id as the caller had it: the stand-in becomes null again."""
    return F.when(F.col(name) != F.lit(NULL_ID), F.col(name))


def text_slices(batch: pa.RecordBatch, column: str = "text", max_bytes: int = 2 << 20):
    """Cuts a batch into runs of rows of about max_bytes of text; a longer text is a run alone."""
    at = batch.schema.get_field_index(column)
    offsets = string_parts(batch.column(at))[1]
    start, n = 0, batch.num_rows
    while start < n:
        stop = int(np.searchsorted(offsets, offsets[start] + max_bytes, side="right")) - 1
        stop = min(n, max(stop, start + 1))
        yield batch.slice(start, stop - start)
        start = stop


def string_parts(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of an Arrow string or binary column without copying; offsets count from 0."""
    large = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    kind = np.dtype(np.int64 if large else np.int32)
    _, offs, data = col.buffers()
    if len(col) == 0 or offs is None:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(offs, kind, len(col) + 1, col.offset * kind.itemsize).astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]
