"""Language identification, words first, character n-grams where a word is unknown.

A model holds, for each language, log frequencies of words and of character n-grams of
lengths n..1, all with additive smoothing.  A known word scores by its word frequencies.  An
unknown word is read left to right: at each place the longest known n-gram scores (with a
discount for each step of backing off) and the reading moves on.  A text's score is the
softmax of the languages' mean score, sharpened by a bounded number of words.

The model is fitted on a bounded sample of labelled rows: about `sample_rows` per
language, chosen by a hash of the id.  The word table holds words seen at least
`min_count` times in that sample, over all languages together.  N-grams come from all its
words, and those of one or two characters all stay, so each language of the sample is
learned, however few words it has.  Both tables are bounded by the sample.

Null text and text without a letter: language `und`, score 0.  With nothing to learn
from, every text is `und`.  An empty table gives an empty result.  Columns named lang_pred
and lang_score are replaced by the ones made here; others are carried through.
"""

from __future__ import annotations

import math
import re
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ajx.llm.common import held_out, stash, table

LETTERS = re.compile(r"[^\W\d_]+").findall
SAMPLE_ROWS, MIN_COUNT, ORDER = 2000, 3, 4
MAX_LANGS = 10_000
SMOOTH, BACKOFF, SHARPEN = 0.5, math.log(0.4), 12
CACHE = 100_000


class Model:
    """langs, and for words and n-grams a dictionary into the rows of `table`, one column of log frequencies a language."""

    def __init__(self, langs: list[str], words: dict[str, int], grams: dict[str, int], table: np.ndarray, order: int):
        self.langs, self.words, self.grams, self.table, self.order = langs, words, grams, table, order
        self.cache: dict[str, int] = {}
        self.cached = np.zeros((0, len(langs)))
        self.unknown = np.full(len(langs), math.log(1e-6))

    def parts(self):
        return self.langs, self.words, self.grams, self.table, self.order

    def backed_off(self, w: str) -> np.ndarray:
        padded, at, total, pieces = f"^{w}$", 0, np.zeros(len(self.langs)), 0
        while at < len(padded):
            for n in range(min(self.order, len(padded) - at), 0, -1):
                row = self.grams.get(padded[at : at + n])
                if row is not None:
                    total += self.table[row] + BACKOFF * (self.order - n)
                    break
            else:
                n, total = 1, total + self.unknown
            pieces += 1
            at += max(1, n - 1)
        return total / max(1, pieces)

    def rows(self, words) -> np.ndarray:
        """A row of scores for each word; rows of unknown words are kept for next time, up to CACHE of them."""
        if len(self.cache) + len(words) > CACHE:
            self.cache.clear()
        if not len(self.cached) or len(self.cache) + len(words) > len(self.cached):
            self.cached = np.concatenate([self.cached[: len(self.cache)], np.zeros((max(CACHE, len(words)), len(self.langs)))])
        known, cache, first = self.words, self.cache, len(self.table)
        index = []
        for w in words:
            i = known.get(w)
            if i is None:
                i = cache.get(w)
                if i is None:
                    i = cache[w] = len(cache)
                    self.cached[i] = self.backed_off(w)
                i += first
            index.append(i)
        at = np.array(index)
        out = np.empty((len(at), len(self.langs)))
        old = at < first
        out[old], out[~old] = self.table[at[old]], self.cached[at[~old] - first]
        return out

    def predict(self, text: str | None) -> tuple[str, float]:
        text = (text or "").lower()
        counts = Counter(LETTERS(text))
        if not counts or not self.langs or not any(map(str.isalpha, text)):
            return "und", 0.0
        n = np.fromiter(counts.values(), np.float64, len(counts))
        mean = n @ self.rows(counts) / n.sum()
        z = np.exp(min(SHARPEN, n.sum()) * (mean - mean.max()))
        best = int(mean.argmax())
        return self.langs[best], float(z[best] / z.sum())


def _frequent(counts: DataFrame, key: str, keep: Column) -> tuple[pd.DataFrame, int]:
    """Rows of (lang, key, n) whose key `keep` accepts by its `total` over all languages, and the number of different keys."""
    totals = stash(counts.groupBy(key).agg(F.sum("n").alias("total")))
    kept = counts.join(totals.filter(keep).select(key), key, "left_semi").toPandas()  # bounded by the sample
    return kept, totals.count()


def _logs(rows: pd.DataFrame, key: str, langs: list[str], whole: np.ndarray, kinds: int) -> tuple[list[str], np.ndarray]:
    """Keys, and a row of smoothed log frequencies for each.  whole: counts the frequencies refer to, a row for each key or one for all."""
    codes, keys = pd.factorize(rows[key], sort=True)
    table = np.zeros((len(keys), len(langs)))
    np.add.at(table, (codes, np.searchsorted(langs, rows["lang"])), rows["n"].to_numpy(float))
    whole = whole(keys) if callable(whole) else whole
    return list(keys), np.log((table + SMOOTH) / (whole + SMOOTH * kinds))


def train(counted: DataFrame, order: int = ORDER, min_count: int = MIN_COUNT) -> Model:
    """counted: (lang, word, n).  The n-grams are counted on the executors; the driver gets the kept words and n-grams."""

    def split(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            found: dict[str, Counter] = defaultdict(Counter)
            for lang, w, c in zip(batch["lang"], batch["word"], batch["n"]):
                padded, own = f"^{w}$", found[lang]
                for n in range(1, order + 1):
                    for at in range(len(padded) - n + 1):
                        own[padded[at : at + n]] += c
            for lang, grams in found.items():
                yield pd.DataFrame({"lang": lang, "gram": list(grams), "n": list(grams.values())})

    grams = stash(counted.mapInPandas(split, "lang string, gram string, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n")))
    words, n_words = _frequent(counted, "word", F.col("total") >= min_count)
    pieces, n_grams = _frequent(grams, "gram", (F.col("total") >= min_count) | (F.length("gram") <= 2))
    per_lang = {r["lang"]: r["n"] for r in counted.groupBy("lang").agg(F.sum("n").alias("n")).collect()}
    langs = sorted(per_lang)
    by_length = np.zeros((order + 1, len(langs)))
    for r in grams.groupBy("lang", F.length("gram").alias("k")).agg(F.sum("n").alias("n")).collect():
        by_length[min(order, r["k"]), langs.index(r["lang"])] += r["n"]
    known, logs = _logs(words, "word", langs, np.array([max(1, per_lang[x]) for x in langs], float), n_words)
    parts, more = _logs(pieces, "gram", langs, lambda keys: by_length[[len(g) for g in keys]], n_grams)
    table = np.concatenate([logs, more])
    return Model(langs, {w: i for i, w in enumerate(known)}, {g: len(known) + i for i, g in enumerate(parts)}, table, order)


def labelled_sample(docs: DataFrame, id_col: str, lang_col: str, rows: int) -> DataFrame:
    """About `rows` labelled rows a language, chosen by a hash of the id; all, where there are fewer."""
    known = docs.filter(F.col(lang_col).isNotNull() & ~held_out(F.col(id_col)))
    rates = known.groupBy(F.col(lang_col).alias("__lang")).agg(F.least(F.lit(1.0), F.lit(float(rows)) / F.count("*")).alias("__rate"))
    if rates.limit(MAX_LANGS + 1).count() <= MAX_LANGS:
        rates = F.broadcast(rates)
    draw = F.pmod(F.xxhash64(F.col(id_col), F.lit(11)), F.lit(1_000_000)) < F.col("__rate") * 1_000_000
    return known.join(rates, F.col(lang_col) == F.col("__lang")).filter(draw).drop("__lang", "__rate")


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample_rows: int = SAMPLE_ROWS) -> Model:
    sample = labelled_sample(docs.select(id_col, text_col, lang_col), id_col, lang_col, sample_rows)

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        found: dict[str, Counter] = defaultdict(Counter)
        for batch in batches:
            for text, lang in zip(batch["text"], batch["lang"]):
                found[lang].update(LETTERS((text or "").lower()))
        for lang, words in found.items():
            yield pd.DataFrame({"lang": lang, "word": list(words), "n": list(words.values())})

    slim = sample.select(F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    counted = slim.mapInPandas(count, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    return train(stash(counted))


def identify(docs: DataFrame, model: Model, keep: list[str], text_col: str = "text") -> DataFrame:
    """The columns `keep`, lang_pred and lang_score.  The model's size is bounded by its sample, so it is broadcast."""
    shared = docs.sparkSession.sparkContext.broadcast(model.parts())

    @F.pandas_udf("struct<lang_pred string, lang_score double>")
    def predict(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        own = Model(*shared.value)
        for texts in batches:
            yield pd.DataFrame([own.predict(t) for t in texts], columns=["lang_pred", "lang_score"])

    keep = [c for c in keep if c not in ("lang_pred", "lang_score")]
    return docs.select(*keep, predict(F.col(text_col)).alias("__p")).select(*keep, "__p.lang_pred", "__p.lang_score")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return identify(docs, fit(docs), ["doc_id"]).select(
        "doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", F.col("lang_score").alias("score")
    )
