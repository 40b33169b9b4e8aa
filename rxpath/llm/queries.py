"""The registered queries of this subpackage, and their SQL where SQL can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe_trie, exact_dedup, near_dedup, packing, secrets, substring_dedup, token_counts, topk_search, toxicity, url_filter


def tokenizer_path(name: str) -> str:
    from rxpath import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_exact_topk(spark, sf_dir):
    return topk_search.exact_topk(_table(spark, sf_dir, "embeddings"), F.col("id") % 20 == 0, k=20)


def op2_substring_dedup(spark, sf_dir):
    return substring_dedup.substring_report(_table(spark, sf_dir, "documents"), window=20)


def op3_minhash_near_dedup(spark, sf_dir):
    return near_dedup.near_classes(_table(spark, sf_dir, "documents"), width=2, percent=80)


def op4_toxicity(spark, sf_dir):
    return toxicity.toxicity_report(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op5_secret_scan(spark, sf_dir):
    return secrets.secret_report(_table(spark, sf_dir, "documents"))


def op6_bpe_trie(spark, sf_dir):
    return bpe_trie.round_trip(_table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))


def op7_url_filter(spark, sf_dir):
    return url_filter.judge(_table(spark, sf_dir, "pages")).drop("score")


def op8_exact_dedup(spark, sf_dir):
    return exact_dedup.exact_groups(_table(spark, sf_dir, "documents"))


def op9_token_counts(spark, sf_dir):
    return token_counts.count_tokens(_table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"), token_counts.durable_cache(spark))


def op10_best_fit_packing(spark, sf_dir):
    return packing.pack(_table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_exact_topk, op2_substring_dedup, op3_minhash_near_dedup, op4_toxicity, op5_secret_scan,
        op6_bpe_trie, op7_url_filter, op8_exact_dedup, op9_token_counts, op10_best_fit_packing,
    )
}

ORACLE_SQL = {
    "op1_exact_topk": """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(64 * CAST(x AS DOUBLE))) AS e
  FROM embeddings
  WHERE embedding IS NOT NULL AND list_count(embedding) = len(embedding)
    AND len(list_filter(embedding, lambda x: NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id AS vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 20 = 0
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s
)
SELECT * FROM r WHERE rank <= 20""",
    "op2_substring_dedup": r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
), p AS (
  SELECT doc_id, unnest(range(1, len(w) - 18)) AS i, w FROM d WHERE len(w) >= 20
), k AS (
  SELECT doc_id, i, array_to_string(w[i:i + 19], ' ') AS passage FROM p
), m AS (
  SELECT doc_id, i, row_number() OVER (PARTITION BY passage ORDER BY doc_id, i) AS nth FROM k
), gone AS (
  SELECT DISTINCT doc_id, unnest(range(i, i + 20)) AS i FROM m WHERE nth > 1
), u AS (
  SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS i FROM d
), kept AS (
  SELECT u.doc_id, count(gone.i) AS n_removed,
         coalesce(string_agg(u.word, ' ' ORDER BY u.i) FILTER (gone.i IS NULL), '') AS t
  FROM u LEFT JOIN gone ON gone.doc_id = u.doc_id AND gone.i = u.i GROUP BY u.doc_id
)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed,
       sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN kept ON kept.doc_id = d.doc_id""",
    "op3_minhash_near_dedup": r"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(
    translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents
), s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 1 THEN [w[1]]
    ELSE list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) END) AS g FROM d WHERE len(w) > 0
), n AS (
  SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), b AS (
  SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS shared FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY ALL
), l AS (
  SELECT a, b FROM b JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * shared >= 80 * (x.n + y.n - shared)
), r AS (
  SELECT doc_id, doc_id AS other FROM d UNION SELECT r.doc_id, l.b FROM r JOIN l ON l.a = r.other
), c AS (
  SELECT doc_id, min(other) AS component_id FROM r GROUP BY doc_id
)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, c.component_id, d.doc_id = c.component_id AS kept
FROM d JOIN c ON c.doc_id = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id""",
    "op8_exact_dedup": r"""
WITH t AS (
  SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents
), g AS (
  SELECT *, min(doc_id) OVER (PARTITION BY text_sha256) AS keep_id,
         CAST(count(*) OVER (PARTITION BY text_sha256) AS BIGINT) AS group_size FROM t
)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM g""",
}
