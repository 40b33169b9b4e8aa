"""Secret spans by fixed patterns and by character Markov models, in DataFrame functions only.

Two first-order character models are fitted on labelled samples: random strings (digests in hex, in
base 64 and in capitals with digits) and ordinary identifiers (words and word pairs of the corpus
joined as identifiers are). A token's score is the mean log-likelihood ratio of its character pairs; a
long token of mixed characters with a high ratio becomes a span of kind `random`.

Positions come from splitting the text at the matches: each match starts after all pieces and matches
before it. They count code points, ends exclusive.

Defined results: a null text is an empty one; a text without findings has empty span strings; base
spans of different kinds may overlap; a `random` span that overlaps a base span is left out; rows that
repeat are scanned each; an empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The base patterns. Group 2 of `assign` has six characters at least.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
BASE = (("assign", ASSIGN), ("access", ACCESS), ("hex", HEX))
ASSIGN_LEAST = 6
#: Tokens that the Markov models judge.
TOKEN = r"[A-Za-z0-9+/_=-]{20,}"
CHARACTERS = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-"
#: Bounds of the labelled samples: documents that give ordinary words, and random strings made.
SAMPLE_DOCS, SAMPLE_STRINGS = 500, 2000
#: Weight of the single-character distribution in each row of a model, in pairs.
BACK_OFF = 10


def _places(text: Column, pattern: str, group: int = 0) -> Column:
    """array<struct<start, end, value>> of the leftmost, non-overlapping matches."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    values = F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
    pieces = F.split(text, pattern, -1)
    steps = F.zip_with(F.slice(pieces, 1, F.size(found)), F.arrays_zip(found.alias("m"), values.alias("v")), lambda p, z: F.struct(F.length(p).alias("gap"), F.length(z["m"]).alias("n"), z["v"].alias("v")))
    empty = F.array().cast("array<struct<start:int,end:int,value:string>>")

    def add(acc, s):
        at = F.coalesce(F.try_element_at(acc, F.lit(-1))["end"], F.lit(0)) + s["gap"]
        return F.concat(acc, F.array(F.struct(at.alias("start"), (at + s["n"]).alias("end"), s["v"].alias("value"))))

    return F.aggregate(steps, empty, add)


def _labelled(spans: Column, kind: str, place: int) -> Column:
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.lit(place).alias("place"), s["end"].alias("end"), F.lit(kind).alias("kind")))


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(F.array_sort(spans), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def labelled_samples(docs: DataFrame) -> DataFrame:
    """(text, is_random): bounded samples of random strings and of identifiers made of the corpus's words."""
    spark = docs.sparkSession
    made = spark.range(SAMPLE_STRINGS).select(F.sha2(F.concat(F.lit("sample"), F.col("id").cast("string")), 512).alias("h"))
    base64 = F.base64(F.unhex("h"))
    random = made.select(F.explode(F.array("h", base64, F.upper(F.substring(F.translate(base64, "+/=", "7Q4"), 1, 40)))).alias("text"), F.lit(True).alias("is_random"))
    ids = docs.where("doc_id IS NOT NULL AND text IS NOT NULL").select("doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(SAMPLE_DOCS).distinct()
    texts = docs.join(F.broadcast(ids), "doc_id", "left_semi").select(F.col("text").cast("string").alias("text"))
    words = texts.select(F.regexp_extract_all(F.col("text"), F.lit("([A-Za-z]{2,}) ([A-Za-z]{2,})"), F.lit(0)).alias("w")).select(F.explode("w").alias("pair"))
    number = F.pmod(F.xxhash64("pair"), F.lit(3000)).cast("string")
    plain = words.select(
        F.explode(F.array(F.concat(F.translate("pair", " ", "_"), F.lit("_"), number), F.concat(F.translate("pair", " ", "-"), F.lit("-"), number, F.lit("-"), number), F.translate(F.initcap("pair"), " ", ""), F.translate(F.lower("pair"), " ", ""))).alias("text"),
        F.lit(False).alias("is_random"),
    )
    return random.unionByName(plain)


def fit(samples: DataFrame) -> list[float]:
    """The log-likelihood ratio of every character pair, row by row of CHARACTERS; rare rows back off to single characters."""
    n = len(CHARACTERS)
    pairs = samples.where(F.length("text") > 1).select(
        "is_random", F.explode(F.transform(F.sequence(F.lit(1), F.length("text") - 1), lambda i: F.substring(F.col("text"), i, F.lit(2)))).alias("p")
    )
    counts = pairs.groupBy("is_random", F.expr(f"locate(substring(p, 1, 1), '{CHARACTERS}')").alias("a"), F.expr(f"locate(substring(p, 2, 1), '{CHARACTERS}')").alias("b")).count()
    seen = {True: [[0] * n for _ in range(n)], False: [[0] * n for _ in range(n)]}
    for r in counts.where("a > 0 AND b > 0").collect():  # n * n rows for each label at most
        seen[r.is_random][r.a - 1][r.b - 1] += r["count"]
    share = {}
    for label, rows in seen.items():
        total = sum(map(sum, rows)) + n
        alone = [(sum(row[b] for row in rows) + 1) / total for b in range(n)]
        share[label] = [[(row[b] + BACK_OFF * alone[b]) / (sum(row) + BACK_OFF) for b in range(n)] for row in rows]
    return [math.log(x / y) for p, q in zip(share[True], share[False], strict=True) for x, y in zip(p, q, strict=True)]


def ratio(token: Column, table: Column) -> Column:
    """Mean log-likelihood ratio over the token's character pairs, random against ordinary."""
    n = len(CHARACTERS)
    codes = F.transform(F.filter(F.split(token, ""), lambda c: c != ""), lambda c: F.call_function("locate", c, F.lit(CHARACTERS)))
    step = lambda acc, c: F.struct(
        (acc["s"] + F.when(acc["last"] > 0, F.element_at(table, ((acc["last"] - 1) * n + c).cast("int"))).otherwise(0.0)).alias("s"), c.alias("last")
    )
    start = F.struct(F.lit(0.0).alias("s"), F.lit(0).alias("last"))
    return F.aggregate(codes, start, step, lambda acc: acc["s"] / F.greatest(F.length(token) - 1, F.lit(1)))


def secret_spans(docs: DataFrame, least_ratio: float = 1.0, model: list[float] | None = None) -> DataFrame:
    """(row, text, found) for each row of docs: itself as a struct, its text or an empty one, and
    array<struct<start, place, end, kind>> of all kinds, sorted."""
    model = model if model is not None else fit(labelled_samples(docs))
    table = F.array(*[F.lit(x) for x in model])
    rows = docs.select(F.struct("*").alias("row"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    text = F.col("text")
    none = F.array().cast("array<struct<start:int,end:int,value:string>>")
    when = lambda pattern, group=0: F.when(text.rlike(pattern), _places(text, pattern, group)).otherwise(none)
    base = rows.withColumns(
        {
            "_assign": F.filter(when(ASSIGN, 2), lambda s: F.length(s["value"]) >= ASSIGN_LEAST),
            "_access": when(ACCESS),
            "_hex": when(HEX),
            "_token": when(TOKEN),
        }
    )
    base = base.withColumn("_base", F.concat(*[_labelled(F.col(f"_{k}"), k, i) for i, (k, _) in enumerate(BASE)]))
    mixed = lambda v: v.rlike("[0-9]") & (v.rlike("[a-z]") | v.rlike("[A-Z]"))
    free = lambda s: ~F.exists("_base", lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"]))
    scored = F.when(
        F.size("_token") > 0,
        F.filter("_token", lambda s: mixed(s["value"]) & free(s) & (ratio(s["value"], table) >= least_ratio)),
    ).otherwise(none)
    return base.select("row", "text", F.array_sort(F.concat("_base", _labelled(scored, "random", 3))).alias("found"))


def secret_report(docs: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans for every row."""
    count = lambda k: F.size(F.filter("found", lambda s: s["kind"] == k)).cast("long")
    base = F.filter("found", lambda s: s["kind"] != "random")
    return secret_spans(docs.select("doc_id", "text")).select(
        F.col("row.doc_id").cast("long").alias("doc_id"),
        *[count(k).alias(f"n_{k}") for k, _ in BASE],
        F.sha2(_joined(base), 256).alias("base_sha256"),
        _joined(F.col("found")).alias("spans"),
    )


def mask_secrets(docs: DataFrame, mark: str = "[secret]") -> DataFrame:
    """docs with every span replaced by the mark; overlapping spans become one mark. Columns as they came."""
    text = F.col("text")
    empty = F.array().cast("array<string>")

    def step(acc, s):
        gap = F.substring(text, acc["at"] + 1, s["start"] - acc["at"])
        fresh = F.concat(acc["out"], F.array(gap, F.lit(mark)))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(s["start"] >= acc["at"], fresh).otherwise(acc["out"]).alias("out"))

    start = F.struct(F.lit(0).alias("at"), empty.alias("out"))
    masked = F.aggregate("found", start, step, lambda acc: F.concat(F.array_join(acc["out"], ""), F.substring(text, acc["at"] + 1, F.length(text))))
    fresh = F.when(F.size("found") > 0, masked).otherwise(F.col("row.text")).alias("text")
    return secret_spans(docs).select(*[fresh if c == "text" else F.col(f"row.`{c}`") for c in docs.columns])
