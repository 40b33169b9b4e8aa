"""Toxicity by a counterfactual-regularised linear classifier over word presence.

A bounded sample of labelled rows trains a logistic regression on the words that tell the labels apart.
Every labelled sentence with an identity term also comes with that term swapped for each other one of its
set; the squared change of the sentence's logit is a penalty, so a neutral mention of a group moves no
score. Word counts, labels of words and sentences by the identity terms they hold are summed on the
executors; the driver gets sums, and of each labelled row the chosen words only. The identity sets are a
parameter: texts without such terms leave a plain logistic regression.

Defined results: a null or wordless text gets the score of a text without known words; scores lie in
[0, 1]; with no label of one kind in the sample the score is that of the prior; labels, lang, source and
doc_id never enter a score; rows that repeat are scored each; a null doc_id is scored (its remainder, as
a text, is that of the empty string); an empty table gives an empty result; extra columns are kept by
`drop_toxic` and not read otherwise.
"""

from __future__ import annotations

import math
from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, string_parts, text_slices
from .tokens import forget
from .wordhash import Words

#: Bound of the labelled sample that trains the model, in rows.
SAMPLE_ROWS = 20_000
#: Words are told apart by this many low bits of their hashes: the model is one array of fixed size.
BITS = 20
#: Features kept after screening, and the least documents a word must occur in.
FEATURES, LEAST_DOCS = 512, 3
THRESHOLD = 0.7
#: Sets of identity terms; within a set each term stands for any other.
IDENTITY = (
    ("women", "men", "girls", "boys", "woman", "man"),
    ("muslim", "christian", "jewish", "hindu", "buddhist", "atheist", "muslims", "christians", "jews", "hindus"),
    ("black", "white", "asian", "latino", "african", "european", "hispanic"),
    ("gay", "straight", "lesbian", "bisexual", "transgender", "heterosexual"),
    ("immigrants", "natives", "refugees", "citizens", "immigrant", "refugee"),
    ("disabled", "blind", "deaf", "elderly", "young", "old"),
)


@dataclass(frozen=True)
class ToxicityModel:
    weights: np.ndarray
    bias: float

    def scores(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        doc, feature = presence(raw, offsets, self.weights != 0)
        z = self.bias + np.bincount(doc, self.weights[feature], minlength=len(offsets) - 1)
        return 1 / (1 + np.exp(-np.clip(z, -60, 60)))


def presence(raw: np.ndarray, offsets: np.ndarray, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(text number, feature) of each distinct word of each text, of the wanted features only."""
    w = Words(raw, offsets, lower=True, letters=True)
    feature = (w.hash & np.uint64((1 << BITS) - 1)).astype(np.int64)
    doc = w.doc
    if wanted is not None:
        keep = wanted[feature]
        feature, doc = feature[keep], doc[keep]
    both = np.unique(doc << BITS | feature)
    return both >> BITS, both & ((1 << BITS) - 1)


def term_features(terms) -> np.ndarray:
    """The feature of each term, by the same hash as in texts."""
    texts = pa.array(list(terms), pa.string())
    return presence(*string_parts(texts))[1]


def sentence_terms(raw: np.ndarray, offsets: np.ndarray, terms: np.ndarray) -> np.ndarray:
    """For each sentence that holds some of the terms (features, 63 at most), a mask of which."""
    w = Words(raw, offsets, lower=True, letters=True)
    feature = (w.hash & np.uint64((1 << BITS) - 1)).astype(np.int64)
    order = np.argsort(terms)
    at = np.minimum(np.searchsorted(terms[order], feature), len(terms) - 1)
    held = np.flatnonzero(terms[order][at] == feature)
    stops = np.cumsum(np.isin(raw, np.frombuffer(b".!?\n", np.uint8)))
    sentence = w.doc[held] * (len(raw) + 1) + stops[w.start[held]]
    key, of = np.unique(sentence, return_inverse=True)
    masks = np.zeros(len(key), np.int64)
    np.bitwise_or.at(masks, of, np.int64(1) << order[at[held]].astype(np.int64))
    return masks


def _features(terms: np.ndarray):
    def run(batches):
        forget()
        for batch in batches:
            for part in text_slices(batch):
                doc, feature = presence(*string_parts(part.column(0)))
                bounds = np.searchsorted(doc, np.arange(part.num_rows + 1))
                own = [feature[a:b].astype(np.int32) for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
                masks = [sentence_terms(*string_parts(part.column(0).slice(i, 1)), terms) if len(terms) and np.isin(terms, x).any() else [] for i, x in enumerate(own)]
                yield pa.record_batch([pa.array(own, pa.list_(pa.int32())), part.column(1), pa.array(masks, pa.list_(pa.int64()))], names=["features", "toxic", "masks"])

    return run


def screen(df: np.ndarray, hits: np.ndarray, positive: int, n: int) -> np.ndarray:
    """How far each word's toxic documents are from those expected, in standard deviations; 0 for rare words."""
    expected = df * positive / n
    return np.where(df >= LEAST_DOCS, (hits - expected) / (np.sqrt(expected * (1 - positive / n)) + 0.5), 0)


def swaps_of(masks: dict[int, int], sets: list[list[int]]) -> list[tuple[int, int, int]]:
    """(i, j, sentences): term i leaves a sentence and j comes, -1 where the sentence holds j already; terms by number."""
    out: dict[tuple[int, int], int] = defaultdict(int)
    for mask, n in masks.items():
        for own in sets:
            for i in own:
                if mask >> i & 1:
                    for j in own:
                        if j != i:
                            out[i, -1 if mask >> j & 1 else j] += n
    return sorted((i, j, n) for (i, j), n in out.items())


def fit_rows(rows: list[np.ndarray], labels: np.ndarray, chosen: np.ndarray, swaps: list[tuple[int, int, int]], counterfactual: float = 1.0, l2: float = 0.02, steps: int = 400) -> ToxicityModel:
    """Logistic regression on the presence of the chosen words, with the penalty on swapped sentences (i, j, sentences) by feature."""
    weights = np.zeros(1 << BITS)
    n, positive = len(labels), int(labels.sum()) if len(labels) else 0
    bias = math.log((positive + 1) / (n - positive + 1))
    if not positive or positive == n or not len(chosen):
        return ToxicityModel(weights, bias)
    place = np.full((1 << BITS) + 1, -1)
    place[chosen] = np.arange(len(chosen))
    doc = np.repeat(np.arange(n), [len(r) for r in rows])
    feature = np.concatenate(rows).astype(np.int64)
    kept = place[feature] >= 0
    doc, col = doc[kept], place[feature[kept]]
    # the logit of a swapped sentence changes by w_j - w_i, or by -w_i where j was there
    si, sj, sn = (np.array(x, dtype=np.int64) for x in zip(*((place[i], place[j], k) for i, j, k in swaps if place[i] >= 0), strict=True)) if any(place[i] >= 0 for i, _, _ in swaps) else (np.zeros(0, np.int64),) * 3
    w, m, v = np.zeros(len(chosen) + 1), np.zeros(len(chosen) + 1), np.zeros(len(chosen) + 1)
    w[-1] = bias
    for t in range(1, steps + 1):
        p = 1 / (1 + np.exp(-(w[-1] + np.bincount(doc, w[col], minlength=n))))
        error = p - labels
        grad = np.append(np.bincount(col, error[doc], minlength=len(chosen)) + l2 * w[:-1], error.sum())
        if len(si):
            change = w[si] - np.where(sj >= 0, w[sj], 0)
            np.add.at(grad, si, counterfactual * sn * change)
            np.add.at(grad, sj[sj >= 0], -(counterfactual * sn * change)[sj >= 0])
        grad /= n
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        w -= 0.1 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    weights[chosen] = w[:-1]
    return ToxicityModel(weights, float(w[-1]))


def held_out():
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 3 == 1


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS, identity=IDENTITY, counterfactual: float = 1.0) -> ToxicityModel:
    """Trains on at most sample_rows labelled rows that are not held out; identity: sets of terms, 63 in all at most."""
    scratch = Scratch(docs.sparkSession)
    sample = (
        labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & ~held_out())
        .groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows)
    )
    terms = np.array([term_features([t])[0] for s in identity for t in s], dtype=np.int64)
    if len(terms) > 63:
        raise ValueError("more than 63 identity terms")
    texts = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = scratch.save(texts.join(F.broadcast(sample), "doc_id").select("text", "toxic").mapInArrow(_features(terms), "features array<int>, toxic int, masks array<long>"), "features")
    n, positive = rows.agg(F.count("*"), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    if not positive or positive == n:
        return fit_rows([np.zeros(0, np.int64)] * n, np.full(n, float(bool(positive))), np.zeros(0, np.int64), [])
    words = rows.select(F.explode("features").alias("f"), "toxic").groupBy("f").agg(F.count("*").alias("df"), F.sum("toxic").alias("hits")).where(F.col("df") >= LEAST_DOCS).toArrow()  # 2**BITS rows at most
    f, df, hits = (words.column(i).to_numpy() for i in range(3))
    z = np.abs(screen(df, hits, positive, n))
    top = np.lexsort((f, -z))[:FEATURES]
    masks = {r.m: r.n for r in rows.select(F.explode("masks").alias("m")).groupBy("m").agg(F.count("*").alias("n")).collect()}  # sentences of the sample at most
    numbers = iter(range(len(terms)))
    swaps = swaps_of(masks, [[next(numbers) for _ in s] for s in identity])
    chosen = np.unique(np.concatenate([f[top[z[top] > 2.5]], terms[sorted({i for i, _, _ in swaps})]]).astype(np.int64))
    if not len(chosen):
        return fit_rows([np.zeros(0, np.int64)] * n, np.append(np.ones(positive), np.zeros(n - positive)), chosen, [])
    few = rows.select(F.array_intersect("features", F.array(*[F.lit(int(x)) for x in chosen])).alias("features"), "toxic").collect()  # sample_rows rows of the chosen words
    sets = sorted((sorted(r.features), r.toxic) for r in few)
    by_feature = [(terms[i], terms[j] if j >= 0 else 1 << BITS, k) for i, j, k in swaps]
    return fit_rows([np.array(x, np.int64) for x, _ in sets], np.array([y for _, y in sets], dtype=float), chosen, by_feature, counterfactual)


def _score(model: ToxicityModel):
    def run(batches):
        forget()
        for batch in batches:
            for part in text_slices(batch):
                s = model.scores(*string_parts(part.column(1)))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(s)], names=["row", "score"])

    return run


def scored(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """(row, score): each row of docs as a struct; a null text is scored as an empty one."""
    filled = docs.select(F.struct("*").alias("row"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return filled.mapInArrow(_score(model), filled.select("row", F.lit(0.0).alias("score")).schema)


def toxicity_report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every row."""
    model = fit(docs, labels)
    return scored(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), model).select("row.doc_id", "score").select(
        "doc_id", held_out().alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted")
    )


def drop_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of docs whose score stays below the threshold."""
    return scored(docs, fit(docs, labels)).where(F.col("score") < THRESHOLD).select("row.*")
