"""URL verdicts: rules first, then gradient-boosted trees on lexical features.

All rows are scored by DataFrame expressions: the trees become nested CASE WHEN columns. Training
takes URLs that a rule labels, drawn by hash up to MAX_TRAIN of them in expectation (the bound of
the fitted sample), counts them by binned feature vector, and boosts on those counts.

Host: after the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased. Path: from
there up to ``?``, ``#`` or the end. A null URL, or one without ``://``, has both empty, no rule,
and the model's verdict on an empty text. Without any labelled URL the model allows everything.
Rows repeated are judged each; other columns are not read.
"""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written

#: (verdict, host, path) of the rules.
RULES = (
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
)
MAX_TRAIN = 100_000
BINS, TREES, DEPTH, RATE, LEAST = 16, 24, 3, 0.3, 1.0
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
FEATURES = ("length", "depth", "digit_ratio", "entropy", "parameters", "labels", "hyphens", "suffix")


def split_url(df: DataFrame) -> DataFrame:
    """Adds host and path to url."""
    rest = F.when(F.instr("url", "://") > 0, F.expr("substring(url, instr(url, '://') + 3)")).otherwise(F.lit(""))
    return (
        df.withColumn("_rest", rest)
        .withColumn("host", F.translate(F.regexp_extract("_rest", r"^[^/?#]*", 0), UPPER, LOWER))
        .withColumn("path", F.regexp_extract("_rest", r"^[^/?#]*([^?#]*)", 1))
        .drop("_rest")
    )


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest fitting rule, as text and verdict; null if none fits."""
    text = verdict = F.lit(None).cast("string")
    for what, top, start in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == top) | host.endswith("." + top)) & path.startswith(start)
        text = F.when(fits, F.lit(top + start)).otherwise(text)
        verdict = F.when(fits, F.lit(what)).otherwise(verdict)
    return text, verdict


def lexical(df: DataFrame) -> DataFrame:
    """Adds the lexical features (all but the suffix's) and the host's suffix."""
    url = F.coalesce(F.col("url"), F.lit(""))
    n = F.greatest(F.char_length(url), F.lit(1))
    drop = lambda pattern, of: F.char_length(of) - F.char_length(F.regexp_replace(of, pattern, ""))
    chars = F.filter(F.split(url, ""), lambda c: c != "")
    share = lambda c: F.size(F.filter("_chars", lambda d: d == c)) / n
    return (
        df.withColumn("_chars", chars)
        .withColumn("length", F.char_length(url).cast("double"))
        .withColumn("depth", drop("/", F.col("path")).cast("double"))
        .withColumn("digit_ratio", drop("[0-9]", url) / n)
        .withColumn(
            "entropy",
            F.round(F.aggregate(F.array_sort(F.array_distinct("_chars")), F.lit(0.0), lambda a, c: a - share(c) * F.log2(share(c))), 9),
        )
        .withColumn("parameters", drop("[?&]", url).cast("double"))
        .withColumn("labels", drop("[.]", F.col("host")).cast("double"))
        .withColumn("hyphens", drop("-", F.col("host")).cast("double"))
        .withColumn("_suffix", F.element_at(F.split("host", "[.]"), -1))
        .drop("_chars")
    )


def boost(x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[float, list[dict]]:
    """Trees on binned features by Newton steps on the logistic loss: (start, trees)."""
    total = weight.sum()
    rate = min(max((y * weight).sum() / total, 1e-6), 1 - 1e-6)
    start = math.log(rate / (1 - rate))
    score, trees = np.full(len(y), start), []

    def grow(rows: np.ndarray, depth: int) -> dict:
        grad, hess = g[rows].sum(), h[rows].sum()
        leaf = {"value": RATE * grad / (hess + LEAST)}
        best = (1e-6, None, None)
        if depth:
            for f in range(x.shape[1]):
                gs = np.cumsum(np.bincount(x[rows, f], g[rows], BINS))[:-1]
                hs = np.cumsum(np.bincount(x[rows, f], h[rows], BINS))[:-1]
                gain = gs**2 / (hs + LEAST) + (grad - gs) ** 2 / (hess - hs + LEAST) - grad**2 / (hess + LEAST)
                cut = int(gain.argmax())
                if gain[cut] > best[0] + 1e-9:
                    best = (gain[cut], f, cut)
        if best[1] is None:
            return leaf
        low = x[rows, best[1]] <= best[2]
        return {"feature": best[1], "cut": best[2], "low": grow(rows[low], depth - 1), "high": grow(rows[~low], depth - 1)}

    def add(tree: dict, rows: np.ndarray) -> None:
        if "value" in tree:
            score[rows] += tree["value"]
        else:
            low = x[rows, tree["feature"]] <= tree["cut"]
            add(tree["low"], rows[low])
            add(tree["high"], rows[~low])

    for _ in range(TREES):
        p = 1 / (1 + np.exp(-score))
        g, h = weight * (y - p), weight * p * (1 - p)
        trees.append(grow(np.arange(len(y)), DEPTH))
        add(trees[-1], np.arange(len(y)))
    return start, trees


def tree_column(tree: dict, bounds: list[list[float]]) -> Column:
    if "value" in tree:
        return F.lit(float(tree["value"]))
    bound = bounds[tree["feature"]]
    if tree["cut"] >= len(bound):
        return tree_column(tree["low"], bounds)
    test = F.col(FEATURES[tree["feature"]]) <= F.lit(float(bound[tree["cut"]]))
    return F.when(test, tree_column(tree["low"], bounds)).otherwise(tree_column(tree["high"], bounds))


def judge(pages: DataFrame, rules=RULES, max_train: int = MAX_TRAIN) -> DataFrame:
    """page_id, host, path, rule, verdict and the model's score (log odds of block)."""
    rows = split_url(pages.select("page_id", "url"))
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    rows = rows.withColumn("rule", rule).withColumn("_label", verdict)
    rows = written(lexical(rows), "url-features")
    suffix = rows.where("_label is not null").groupBy("_suffix").agg(
        F.log((F.sum((F.col("_label") == "block").cast("int")) + 1) / (F.sum((F.col("_label") == "allow").cast("int")) + 1)).alias("suffix")
    )
    rows = rows.join(suffix, "_suffix", "left").withColumn("suffix", F.round(F.coalesce("suffix", F.lit(0.0)), 9))
    labelled = rows.where("_label is not null")
    known = labelled.count()
    if not known:
        score = F.lit(-1.0)
    else:
        share = min(1.0, max_train / known)
        drawn = labelled.where(F.pmod(F.xxhash64("url"), F.lit(1 << 30)) < int(share * (1 << 30)))
        cuts = [i / BINS for i in range(1, BINS)]
        marks = drawn.agg(*(F.percentile_approx(f, F.array(*map(F.lit, cuts)), 10_000).alias(f) for f in FEATURES)).first()
        bounds = [sorted(set(marks[f] or [])) for f in FEATURES]
        binned = lambda f, b: reduce(lambda a, x: a + (F.col(f) > F.lit(float(x))).cast("int"), b, F.lit(0))
        vectors = (
            drawn.select(*(binned(f, b).alias(f) for f, b in zip(FEATURES, bounds, strict=True)), (F.col("_label") == "block").cast("int").alias("y"))
            .groupBy(*FEATURES, "y")
            .count()
            .orderBy(*FEATURES, "y")
            .collect()
        )
        if not vectors:
            score = F.lit(-1.0)
        else:
            data = np.array([list(v) for v in vectors], dtype=np.int64)
            start, trees = boost(data[:, :-2], data[:, -2].astype(float), data[:, -1].astype(float))
            score = reduce(lambda a, t: a + tree_column(t, bounds), trees, F.lit(float(start)))
    return rows.withColumn("score", score).select(
        "page_id", "host", "path", "rule", F.coalesce("_label", F.when(F.col("score") > 0, "block").otherwise("allow")).alias("verdict"), "score"
    )
