"""Quality classifier: a sparse ensemble of rules over text statistics.

Small trees are grown by boosting on a bounded labelled sample; every path from a root to
a node is a conjunction of comparisons, a rule.  A logistic model with an L1 penalty gives
most rules weight zero.  The rest are compiled into Spark column expressions over the
statistics, which are themselves column expressions, so scoring is one projection.

Statistics of null or empty text are those of a text without words.  Documents without a
label are scored like others.  With fewer than two classes to learn from, every score is
the share of label 1 (0.5 with no labels at all).
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ajx.llm.common import WORD, held_out, table

MAX_SAMPLE = 20_000
MARKS = ("|", "!", "#", "%", "$", "&", "*")


def statistics(text: Column) -> dict[str, Column]:
    """name -> expression over the array of words, the text and its length; see `with_statistics`."""
    words, n, chars = F.col("__words"), F.col("__n"), F.col("__chars")
    per_char = F.greatest(chars, F.lit(1)).cast("double")
    per_word = F.greatest(n, F.lit(1)).cast("double")

    def share_of(mark):
        return (chars - F.length(F.replace(text, F.lit(mark), F.lit("")))) / per_char

    stats = {
        "log_words": F.log1p(n.cast("double")),
        "word_length": chars / per_word,
        "distinct_words": F.size(F.array_distinct(words)) / per_word,
        "upper": F.length(F.regexp_replace(text, r"[^\p{Lu}]+", "")) / per_char,
        "digits": F.length(F.regexp_replace(text, r"[^0-9]+", "")) / per_char,
        "stops": (chars - F.length(F.replace(text, F.lit("."), F.lit("")))) / per_word,
        "commas": (chars - F.length(F.replace(text, F.lit(","), F.lit("")))) / per_word,
        "lines": (1 + chars - F.length(F.replace(text, F.lit("\n"), F.lit("")))) / per_word,
        "links": (chars - F.length(F.replace(text, F.lit("http"), F.lit("")))) / per_word,
    }
    return stats | {f"mark_{i}": share_of(m) for i, m in enumerate(MARKS)}


def with_statistics(docs: DataFrame, keep: list[str], text_col: str) -> tuple[DataFrame, list[str]]:
    """The columns `keep` and one struct `stats`."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    base = docs.select(*keep, text.alias("__text"))
    base = base.withColumn("__words", F.regexp_extract_all("__text", F.lit(WORD), F.lit(0)))
    base = base.withColumns({"__n": F.size("__words"), "__chars": F.length("__text")})
    stats = statistics(F.col("__text"))
    return base.select(*keep, F.struct(*(c.cast("double").alias(k) for k, c in stats.items())).alias("stats")), list(stats)


Condition = tuple[int, bool, float]  # feature, above, threshold


def grow_tree(x: np.ndarray, target: np.ndarray, weight: np.ndarray, depth: int, least: int, bins: int = 32) -> tuple[list[tuple[Condition, ...]], np.ndarray]:
    """Paths of a least-squares tree on binned features, and its fitted values."""
    paths, fitted = [], np.zeros(len(target))

    def split(rows: np.ndarray, path: tuple[Condition, ...]) -> None:
        w, t = weight[rows], target[rows]
        fitted[rows] = np.sum(w * t) / max(np.sum(w), 1e-12)
        if path:
            paths.append(path)
        if len(path) == depth or len(rows) < 2 * least:
            return
        best = (1e-9, -1, 0.0)
        for f in range(x.shape[1]):
            values = x[rows, f]
            for cut_at in np.unique(np.quantile(values, np.linspace(0, 1, bins + 1)[1:-1])):
                right = values > cut_at
                k = int(right.sum())
                if k < least or len(rows) - k < least:
                    continue
                wr = w[right].sum()
                wl = w.sum() - wr
                if wr <= 0 or wl <= 0:
                    continue
                tr, all_ = (w[right] * t[right]).sum(), (w * t).sum()
                gain = tr * tr / wr + (all_ - tr) ** 2 / wl - all_**2 / (wr + wl)
                if gain > best[0]:
                    best = (gain, f, float(cut_at))
        _, f, at = best
        if f >= 0:
            right = x[rows, f] > at
            split(rows[right], (*path, (f, True, at)))
            split(rows[~right], (*path, (f, False, at)))

    split(np.arange(len(target)), ())
    return paths, fitted


def holds(rule: tuple[Condition, ...], x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for f, above, at in rule:
        out &= (x[:, f] > at) == above
    return out


def extract_rules(x: np.ndarray, y: np.ndarray, trees: int = 24, depth: int = 3, rate: float = 0.3) -> list[tuple[Condition, ...]]:
    """Paths of boosted trees on seeded halves of the sample, each rule once."""
    rng, margin = np.random.default_rng(0), np.zeros(len(y))
    least = max(2, len(y) // 500)
    rules: dict[frozenset, tuple[Condition, ...]] = {}
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        part = rng.random(len(y)) < 0.5
        if part.sum() < 4:
            part[:] = True
        hess = np.maximum(p * (1 - p), 1e-3)
        paths, _ = grow_tree(x[part], ((y - p) / hess)[part], hess[part], depth, least)
        for path in paths:
            rules.setdefault(frozenset(path), path)
        step = np.zeros(len(y))
        for path in paths:  # the deepest path that holds wins
            at = holds(path, x)
            step[at] = np.clip(np.sum((y - p)[at]) / max(np.sum(hess[at]), 1e-9), -4, 4)
        margin += rate * step
    return list(rules.values())


def lasso_logistic(a: np.ndarray, y: np.ndarray, penalty: float, steps: int = 800) -> tuple[float, np.ndarray]:
    """Intercept and weights by accelerated proximal gradient."""
    n, k = a.shape
    b = np.concatenate([np.ones((n, 1)), a], axis=1)
    lip = 0.25 * np.linalg.norm(b, 2) ** 2 / n + 1e-9
    w = np.zeros(k + 1)
    w[0] = math.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6))
    z, t = w.copy(), 1.0
    for _ in range(steps):
        grad = b.T @ (1 / (1 + np.exp(-np.clip(b @ z, -50, 50))) - y) / n
        new = z - grad / lip
        new[1:] = np.sign(new[1:]) * np.maximum(np.abs(new[1:]) - penalty / lip, 0)
        t2 = (1 + math.sqrt(1 + 4 * t * t)) / 2
        z, w, t = new + (t - 1) / t2 * (new - w), new, t2
    return float(w[0]), w[1:]


class RuleModel:
    """An intercept and weighted rules over named statistics."""

    def __init__(self, names: list[str], intercept: float, rules: list[tuple[tuple[Condition, ...], float]]):
        self.names, self.intercept, self.rules = names, intercept, rules

    def margin(self, stats: Column) -> Column:
        total = F.lit(self.intercept)
        for rule, weight in self.rules:
            test = F.lit(True)
            for f, above, at in rule:
                value = stats[self.names[f]]
                test = test & ((value > at) if above else (value <= at))
            total = total + F.when(test, F.lit(weight)).otherwise(0.0)
        return total

    def score(self, stats: Column) -> Column:
        return 1 / (1 + F.exp(-self.margin(stats)))


def fit_rules(x: np.ndarray, y: np.ndarray, names: list[str], penalty: float = 0.002) -> RuleModel:
    if not len(y) or y.min() == y.max():
        share = min(max(float(y.mean()) if len(y) else 0.5, 1e-6), 1 - 1e-6)
        return RuleModel(names, math.log(share / (1 - share)), [])
    rules = extract_rules(x, y)
    if not rules:
        return RuleModel(names, math.log(y.mean() / (1 - y.mean())), [])
    a = np.stack([holds(r, x) for r in rules], axis=1).astype(float)
    intercept, weights = lasso_logistic(a, y, penalty)
    return RuleModel(names, intercept, [(r, float(w)) for r, w in zip(rules, weights) if abs(w) > 1e-6])


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", max_sample: int = MAX_SAMPLE) -> RuleModel:
    """Learn from labelled rows outside the held-out fold, at most about `max_sample` of them, chosen by a hash of the id."""
    known = labels.filter(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out(F.col(id_col)))
    known = known.groupBy(id_col).agg(F.max(label_col).cast("double").alias("__y"))
    n = known.count()
    if n > max_sample:
        known = known.filter(F.pmod(F.xxhash64(F.col(id_col), F.lit(5)), F.lit(1_000_000)) < 1_000_000 * max_sample // n)
    rows, names = with_statistics(docs.select(id_col, text_col).join(known, id_col), [id_col, "__y"], text_col)
    got = rows.select("__y", *(F.col(f"stats.{k}").alias(k) for k in names), F.xxhash64(id_col).alias("__o")).toPandas().sort_values("__o")
    return fit_rules(got[names].to_numpy(float), got["__y"].to_numpy(float), names)


def score_quality(docs: DataFrame, model: RuleModel, keep: list[str], text_col: str = "text") -> DataFrame:
    """The columns `keep`, the statistics and `score`."""
    rows, _ = with_statistics(docs, keep, text_col)
    return rows.withColumn("score", model.score(F.col("stats")))


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit(docs, table(spark, sf_dir, "labels").select("doc_id", "quality"))
    return score_quality(docs, model, ["doc_id"]).select(
        "doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted")
    )
