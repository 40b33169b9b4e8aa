"""The pipeline, stage by stage against plain Python, and its stages on tables without rows or with odd ones."""

import itertools
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest

import corpus_pipeline
from rxpath.llm import secrets, toxicity
from rxpath.llm.queries import tokenizer_path

SF = "/root/testdata/sf0.001"
SPACE = re.compile(r"[\x20\x09-\x0D]+")


def shingle_set(text):
    w = [re.sub("[A-Z]", lambda m: m[0].lower(), x) for x in SPACE.split(text or "") if x]
    return {tuple(w[k : k + 5]) for k in range(len(w) - 4)} or ({tuple(w)} if w else set())


def test_pipeline_against_brute_force(spark):
    from tokenizers import Tokenizer

    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    text = {r.doc_id: r.text for r in docs.collect()}
    rejected = {r.doc_id for r in toxicity.toxicity_report(docs, labels).where("predicted = 1").collect()}
    left = [i for i in sorted(text) if i not in rejected]
    first = {}
    left = [i for i in left if first.setdefault(SPACE.sub(" ", text[i] or ""), i) == i]
    sets, root = {i: shingle_set(text[i]) for i in left}, {i: i for i in left}
    for a, b in itertools.combinations(left, 2):
        if sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
            x, y = sorted((root[a], root[b]))
            root = {k: x if v == y else v for k, v in root.items()}
    left = [i for i in left if root[i] == i]
    kept = docs.where(docs.doc_id.isin(left))
    masked = {r.doc_id: r.text for r in secrets.mask_secrets(kept).collect()}
    # each span of the report, and no other character, is masked
    for r in secrets.secret_report(kept).collect():
        spans = sorted((int(a), int(b)) for _, a, b in (x.split(":") for x in (r.spans or "").split(",") if x))
        merged = []
        for a, b in spans:
            if merged and a < merged[-1][1]:
                merged[-1][1] = max(b, merged[-1][1])
            else:
                merged.append([a, b])
        want = text[r.doc_id]
        for a, b in reversed(merged):
            want = want[:a] + "[secret]" + want[b:]
        assert masked[r.doc_id] == want
    t = Tokenizer.from_file(tokenizer_path("word_bpe_49k.json"))
    rows, load = defaultdict(list), defaultdict(list)
    for r in corpus_pipeline.run(spark, SF).collect():
        rows[r.doc_id].append((r.piece, r.start, r.length, r.ids_crc32))
        load[r.sequence_id].append((r.offset, r.length))
    assert sorted(rows) == left
    for i in left:
        ids = [*t.encode(masked[i] or "", add_special_tokens=False).ids, 0]
        cut = [ids[k : k + 2048] for k in range(0, len(ids), 2048)]
        assert sorted(rows[i]) == [(k, 2048 * k, len(c), zlib.crc32(np.array(c, "<u4").tobytes())) for k, c in enumerate(cut)]
    for own in load.values():
        own.sort()
        assert [o for o, _ in own] == [sum(n for _, n in own[:k]) for k in range(len(own))] and sum(n for _, n in own) <= 2048


def test_stages_keep_columns(spark, tmp_path):
    left = spark.read.parquet(f"{SF}/documents.parquet")
    for i, (name, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        out = stage(spark, left, SF)
        out.write.parquet(f"{tmp_path}/{i}")
        kept = spark.read.parquet(f"{tmp_path}/{i}")
        assert kept.columns == left.columns, name
        assert kept.select("doc_id").subtract(left.select("doc_id")).count() == 0
        left = kept


@pytest.mark.parametrize("stage", range(5))
def test_stages_on_odd_tables(spark, stage):
    name, run = corpus_pipeline.STAGES[stage]
    schema = "doc_id long, text string, row string, key int, digest string, _id long, score double, node long"
    assert run(spark, spark.createDataFrame([], schema), SF).collect() == []
    rows = [(1, "a b"), (1, "a b"), (1, "c d"), (None, None), (None, ""), (2, "a  b"), (3, "x" * 20_000), (4, "password = hunter2222")]
    df = spark.createDataFrame([(i, t, "r", 1, "d", 2, 0.5, 3) for i, t in rows], schema)
    out = run(spark, df, SF)
    if stage < 4:
        assert out.columns == df.columns
    rows_out = out.collect()
    got = sorted(str(r.doc_id) for r in rows_out if stage < 4 or r.piece == 0)
    every = ["1", "1", "1", "2", "3", "4", "None", "None"]
    # exact copies: one row of "a b", one of "c d", one empty text; near copies: texts of a null id and of 1 stand for their classes
    assert got == {1: ["1", "1", "3", "4", "None"], 2: ["1", "1", "1", "3", "4", "None", "None"]}.get(stage, every), name
