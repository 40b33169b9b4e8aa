"""Token counts through a digest cache: only texts whose digest the cache lacks are encoded, once each.

The cache is a Parquet table (digest, tokenizer, n_tokens), keyed by the digest of the content and by
that of the tokenizer file and library version. Counts depend on every byte of a text, so the
normalised content is the UTF-8 text itself, a null one empty. Texts travel compressed and once for each
distinct digest and task. Digests of very many rows are few; their counts are broadcast, the others meet
by a shuffle.

Defined results: a null text has no bytes and no tokens; special strings inside texts are as the
library has them by default; copies are encoded once and counted each; a second run over the same texts
encodes nothing; an empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, frequent_keys, shared_dir, text_slices
from .tokens import kept, load_tokenizer

LIMIT = 512
CACHE_SCHEMA = "digest binary, tokenizer string, n_tokens long"


def tokenizer_version(path: str) -> str:
    with open(path, "rb") as f:
        content = f.read()
    if path.endswith(".model"):
        import sentencepiece as library
    else:
        import tokenizers as library
    return hashlib.sha256(content + library.__version__.encode()).hexdigest()


def _counter(path: str):
    """A function from texts to token counts, without begin, end or added special tokens."""
    if path.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        return lambda texts: [len(x) for x in model.encode(texts, num_threads=1)]
    t = load_tokenizer(path)
    return lambda texts: [len(x) for x in t.encode_batch_fast(texts, add_special_tokens=False)]


def _compress(batches):
    import zstandard

    for batch in batches:
        pack = zstandard.ZstdCompressor(level=1).compress
        seen: dict[bytes, bytes] = {}
        for digest, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if digest not in seen:
                seen[digest] = pack(text.encode())
        yield pa.record_batch([pa.array(list(seen), pa.binary()), pa.array(list(seen.values()), pa.binary())], names=["digest", "packed"])


def _count(path: str, version: str):
    def run(batches):
        import zstandard

        counter = kept(("counter", path), lambda: _counter(path))
        for batch in batches:
            for part in text_slices(batch, "packed", 1 << 19):
                unpack = zstandard.ZstdDecompressor().decompress
                texts = [unpack(x).decode() for x in part.column(1).to_pylist()]
                yield pa.record_batch(
                    [part.column(0), pa.array([version] * len(texts), pa.string()), pa.array(counter(texts), pa.int64())],
                    names=["digest", "tokenizer", "n_tokens"],
                )

    return run


def durable_cache(spark) -> str:
    """The cache that all runs of a cluster share."""
    return f"{shared_dir(spark)}/token-counts"


def count_tokens(docs: DataFrame, path: str, cache_path: str | None = None) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of every row; new counts are appended to the cache at cache_path (none: one of this run)."""
    spark = docs.sparkSession
    version = tokenizer_version(path)
    scratch = Scratch(spark)
    cache_path = cache_path or f"{scratch.root}/cache"
    spark.createDataFrame([], CACHE_SCHEMA).write.mode("append").parquet(cache_path)
    stored = lambda: spark.read.schema(CACHE_SCHEMA).parquet(cache_path).where(F.col("tokenizer") == version)
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    digest = F.unhex(F.sha2(text, 256)).alias("digest")
    keyed = scratch.save(docs.select(F.col("doc_id").cast("long").alias("doc_id"), digest, F.octet_length(text).cast("long").alias("n_bytes")), "digests")
    misses = docs.select(digest, text.alias("text")).mapInArrow(_compress, "digest binary, packed binary").dropDuplicates(["digest"])
    misses.join(stored(), "digest", "left_anti").mapInArrow(_count(path, version), CACHE_SCHEMA).write.mode("append").parquet(cache_path)
    counts = stored().groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))
    hot = scratch.save(counts.join(F.broadcast(frequent_keys(keyed, "digest")), "digest", "left_semi"), "hot")
    marked = keyed.join(F.broadcast(hot), "digest", "left")
    rest = marked.where("n_tokens IS NULL").drop("n_tokens").join(counts, "digest")
    return marked.where("n_tokens IS NOT NULL").unionByName(rest).select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > LIMIT).alias("over_limit"))
