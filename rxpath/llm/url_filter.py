"""URL verdicts by host and path rules, else by boosted trees on lexical features; DataFrame functions only.

URLs that a rule fits are the labelled ones. Split points of each feature (length, depth, digit ratio,
entropy, parameters, share of blocked URLs under the host's suffix) are quantiles of the labelled URLs, so
these come down to counts over at most CELLS level combinations: the trees are boosted on those counts,
exactly as on all the rows at these split points, and become one SQL expression. A labelled URL's suffix
share is that of the other half of the labelled URLs, so no URL sees its own label. The SUFFIXES most
frequent suffixes have a share of their own; the others have the overall one.

Defined results: a null URL, or one without `://`, has empty host and path, fits no rule and is judged as
an empty string; of rules that fit, the longest wins; without labelled URLs of both kinds the verdict is
that of the kind there is, and allow if there is none; rows that repeat are judged each; an empty table
gives an empty result; extra columns are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Verdict, host and path of each rule.
RULES = (("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/"))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
FEATURES = ("n_chars", "depth", "digits", "entropy", "params", "suffix")
#: Split points of a feature at most: they bound the level combinations that the driver gets.
POINTS = 5
CELLS = (POINTS + 1) ** len(FEATURES)
#: Suffixes with a share of their own: a bound on the size of the model.
SUFFIXES = 256


def with_parts(pages: DataFrame) -> DataFrame:
    url = F.coalesce(F.col("url").cast("string"), F.lit(""))
    host = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return pages.withColumns({"host": F.translate(host, UPPER, LOWER), "path": F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1)})


def rule_of(rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) columns of the longest rule that fits host and path; null if none does."""
    fits = lambda host, path: ((F.col("host") == host) | F.endswith(F.col("host"), F.lit(f".{host}"))) & F.startswith(F.col("path"), F.lit(path))
    ranked = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2]))
    pick = lambda value: F.coalesce(*[F.when(fits(h, p), F.lit(value(v, h, p))) for v, h, p in ranked])
    return pick(lambda v, h, p: h + p), pick(lambda v, h, p: v)


def _suffix() -> Column:
    """The host's last label."""
    return F.substring_index("host", ".", -1)


def _entropy(text: Column) -> Column:
    n = F.length(text)
    share = lambda c: (n - F.length(F.replace(text, c, F.lit("")))) / n
    seen = F.array_distinct(F.filter(F.split(text, ""), lambda c: c != ""))
    return F.coalesce(F.aggregate(seen, F.lit(0.0), lambda acc, c: acc - share(c) * F.log2(share(c))), F.lit(0.0))


def _looked_up(shares: dict[str, float], prior: float) -> Column:
    if not shares:
        return F.lit(prior)
    return F.coalesce(F.element_at(F.create_map(*[F.lit(x) for kv in shares.items() for x in kv]), _suffix()), F.lit(prior))


def with_values(parts: DataFrame, suffix_share: Column) -> DataFrame:
    """Adds x_<feature>, the value of each lexical feature."""
    url = F.coalesce(F.col("url").cast("string"), F.lit(""))
    query = F.regexp_extract(url, r"(?s)\?([^#]*)", 1)
    values = {
        "n_chars": F.length(url),
        "depth": F.size(F.filter(F.split("path", "/"), lambda s: s != "")),
        "digits": F.length(F.regexp_replace(url, "[^0-9]", "")) / F.greatest(F.length(url), F.lit(1)),
        "entropy": F.round(_entropy(url), 9),
        "params": F.when(query == "", 0).otherwise(F.size(F.split(query, "&"))),
        "suffix": suffix_share,
    }
    return parts.withColumns({f"x_{k}": values[k].cast("double") for k in FEATURES})


def with_levels(valued: DataFrame, points: dict[str, tuple[float, ...]]) -> DataFrame:
    """Adds f_<feature>: how many of its split points a value is above."""
    level = lambda k: sum([(F.col(f"x_{k}") > F.lit(e)).cast("int") for e in points[k]], F.lit(0))
    return valued.withColumns({f"f_{k}": level(k) for k in FEATURES})


@dataclass(frozen=True)
class Leaf:
    value: float


@dataclass(frozen=True)
class Split:
    feature: str
    level: int
    low: Split | Leaf
    high: Split | Leaf

    def sql(self) -> str:
        side = lambda x: x.sql() if isinstance(x, Split) else repr(x.value)
        return f"CASE WHEN f_{self.feature} <= {self.level} THEN {side(self.low)} ELSE {side(self.high)} END"


def _grow(rows: list[tuple], depth: int, ridge: float = 1.0):
    """A tree on (levels, gradient, curvature) rows: the split of largest gain, or a leaf."""
    g, h = sum(r[1] for r in rows), sum(r[2] for r in rows)
    best = (1e-6, None, None)
    for k in range(len(FEATURES)) if depth else ():
        for level in sorted({r[0][k] for r in rows})[:-1]:
            low = [(r[1], r[2]) for r in rows if r[0][k] <= level]
            if 0 < len(low) < len(rows):
                gl, hl = sum(x for x, _ in low), sum(x for _, x in low)
                gain = gl**2 / (hl + ridge) + (g - gl) ** 2 / (h - hl + ridge) - g**2 / (h + ridge)
                if gain > best[0]:
                    best = (gain, k, level)
    if best[1] is None:
        return Leaf(-0.3 * g / (h + ridge))
    _, k, level = best
    return Split(FEATURES[k], level, _grow([r for r in rows if r[0][k] <= level], depth - 1), _grow([r for r in rows if r[0][k] > level], depth - 1))


def _value(tree, levels: tuple) -> float:
    while isinstance(tree, Split):
        tree = tree.low if levels[FEATURES.index(tree.feature)] <= tree.level else tree.high
    return tree.value


def boost(cells: list[tuple[tuple, float, float]], rounds: int = 20, depth: int = 3) -> tuple[float, list]:
    """(start, trees) from (levels, blocked count, allowed count) cells, by logistic loss."""
    blocked, allowed = sum(c[1] for c in cells), sum(c[2] for c in cells)
    start = math.log((blocked + 0.5) / (allowed + 0.5)) if blocked or allowed else -1.0
    trees: list = []
    if not blocked or not allowed:
        return start, trees
    z = [start] * len(cells)
    for _ in range(rounds):
        p = [1 / (1 + math.exp(-max(-50, min(50, x)))) for x in z]
        rows = [(c[0], q * (c[1] + c[2]) - c[1], max(1e-9, q * (1 - q) * (c[1] + c[2]))) for c, q in zip(cells, p, strict=True)]
        tree = _grow(rows, depth)
        if isinstance(tree, Leaf):
            break
        trees.append(tree)
        z = [x + _value(tree, c[0]) for x, c in zip(z, cells, strict=True)]
    return start, trees


@dataclass(frozen=True)
class UrlModel:
    suffix_share: dict[str, float]
    prior: float
    points: dict[str, tuple[float, ...]]
    start: float
    trees: list

    def scored(self, parts: DataFrame) -> DataFrame:
        """Adds score, the log-odds of block, to rows with url, host and path."""
        levels = with_levels(with_values(parts, _looked_up(self.suffix_share, self.prior)), self.points)
        return levels.withColumn("score", sum([F.expr(t.sql()) for t in self.trees], F.lit(self.start)))


def labelled(pages: DataFrame, rules=RULES) -> DataFrame:
    """url, host, path, label (1: block) of every URL that a rule fits."""
    _, verdict = rule_of(rules)
    return with_parts(pages.select("url")).withColumn("label", (verdict == "block").cast("int")).where("label IS NOT NULL")


def fit_labelled(rows: DataFrame) -> UrlModel:
    """Trains on rows (url, host, path, label)."""
    half = F.pmod(F.xxhash64("url"), F.lit(2))
    counts = [F.sum(F.when(half == f, x)).alias(f"{n}{f}") for f in (0, 1) for n, x in (("b", F.col("label")), ("n", F.lit(1)))]
    by_suffix = rows.groupBy(_suffix().alias("suffix")).agg(F.count("*").alias("n"), F.sum("label").alias("b"), *counts).orderBy(F.desc("n"), "suffix").limit(SUFFIXES).collect()
    total = rows.agg(F.coalesce(F.sum("label"), F.lit(0)).alias("b"), F.count("*").alias("n")).first()
    prior = (total.b + 1) / (total.n + 2)
    share = lambda b, n: ((b or 0) + 5 * prior) / ((n or 0) + 5)
    of = [{r.suffix: share(r[f"b{f}"], r[f"n{f}"]) for r in by_suffix} for f in (0, 1)]
    valued = with_values(rows, F.when(half == 0, _looked_up(of[1], prior)).otherwise(_looked_up(of[0], prior)))
    at = F.array(*[F.lit((i + 1) / (POINTS + 1)) for i in range(POINTS)])
    ends = valued.agg(*[F.percentile_approx(f"x_{k}", at, F.lit(100_000)).alias(k) for k in FEATURES]).first()
    points = {k: tuple(sorted(set(ends[k] or ()))) for k in FEATURES}
    names = [f"f_{k}" for k in FEATURES]
    cells = with_levels(valued, points).groupBy(*names).agg(F.sum("label").alias("b"), F.count("*").alias("n")).orderBy(*names).collect()  # CELLS rows at most
    return UrlModel({r.suffix: share(r.b, r.n) for r in by_suffix}, prior, points, *boost([(tuple(r[x] for x in names), float(r.b), float(r.n - r.b)) for r in cells]))


def fit(pages: DataFrame, rules=RULES) -> UrlModel:
    """Trains on every URL that a rule fits."""
    return fit_labelled(labelled(pages, rules))


def held_out_accuracy(pages: DataFrame, rules=RULES) -> DataFrame:
    """(n, right, majority): labelled URLs of one host in three, judged by a model of the other hosts, and by the commoner label."""
    rows = labelled(pages, rules)
    out = F.pmod(F.xxhash64("host"), F.lit(3)) == 0
    judged = fit_labelled(rows.where(~out)).scored(rows.where(out))
    right = ((F.col("score") >= 0).cast("int") == F.col("label")).cast("double")
    return judged.agg(F.count("*").alias("n"), F.avg(right).alias("right"), F.greatest(F.avg("label"), 1 - F.avg("label")).alias("majority"))


def judge(pages: DataFrame, model: UrlModel | None = None, rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict and score of every row."""
    model = model or fit(pages, rules)
    rule, verdict = rule_of(rules)
    rows = with_parts(pages.select("page_id", "url")).withColumns({"rule": rule, "by_rule": verdict})
    return model.scored(rows).select(
        "page_id", "host", "path", "rule", F.coalesce("by_rule", F.when(F.col("score") >= 0, "block").otherwise("allow")).alias("verdict"), "score"
    )
