"""Quality rules by line sequence labelling.

The lines of a text that hold a word are a sequence; a linear-chain conditional random
field with two labels (content, boilerplate) is decoded by Viterbi, and the words in
content lines as a share of all words decide whether the document stays.  A line's
emission score is a weighted sum of features of the line alone; the transition score
favours runs of one label, with a weight of its own for either change.  `fit` trains the
weights on labelled sequences by maximum likelihood.

Two bounded samples, chosen by a hash of the id, give weak labels: `document_sequences`
takes the lines of labelled documents outside the held-out fold, each with its document's
quality; `page_sequences` takes the blocks of web pages as lines, with the verdicts of the
block rules, and so teaches changes inside a sequence.  PRIOR holds weights for tables
without samples, and damps the trained ones.

Base figures are counted over the whole text.  Null text has no words; such a document
fails the base rule and is not kept.  Repeated rows each get a row; an empty table gives an
empty result; other columns are not returned.  Texts of any length
are decoded whole; memory is proportional to the longest text of a batch.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ajx.llm.common import held_out, table

FEATURES = ("bias", "long", "very_short", "ends_sentence", "symbols", "upper", "bars", "repeats", "seen", "digits", "link")
#: Score of content over boilerplate for each feature, then what a step into and out of content costs.
PRIOR = np.array([1.0, 1.2, -0.7, 0.8, -6.0, -4.0, -6.0, -4.0, -1.2, -3.0, -2.5, 0.8, 0.8])
SAMPLE_PAGES, SAMPLE_DOCS = 300, 300

SPLIT = re.compile(r"[^\x20\x09-\x0D]+").findall
SYMBOLS = re.compile(r"[#*$%&|<>]").findall
UPPER = re.compile(r"[A-ZÀ-ÖØ-Þ]").findall
DIGIT = re.compile(r"[0-9]").findall
WINDOW, REPEAT_SHARE, MIN_WORDS = 8, 30, 20


def repeated_words(words: list[str], window: int = WINDOW) -> int:
    """Words covered by windows that occur twice or more in the text."""
    n = len(words) - window + 1
    if n < 2:
        return 0
    ids: dict[str, int] = {}
    seq = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, len(words))
    if len(ids) == len(words):
        return 0
    # windows are numbered by doubling: equal pairs of equal halves are equal windows, with no hash in between
    width, code = 1, seq
    while width < window:
        step = min(width, window - width)
        top = int(code.max()) + 1
        pair = code[: len(code) - step] * top + code[step:]
        width += step
        order = np.argsort(pair, kind="stable")
        fresh = np.concatenate(([False], pair[order][1:] != pair[order][:-1]))
        code = np.empty(len(pair), np.int64)
        code[order] = np.cumsum(fresh)
        if len(code) and int(code.max()) + 1 == len(code):
            return 0
    often = np.bincount(code)[code] > 1
    cover = np.zeros(len(words) + 1, np.int64)
    at = np.flatnonzero(often)
    np.add.at(cover, at, 1)
    np.add.at(cover, at + window, -1)
    return int(np.count_nonzero(np.cumsum(cover[:-1]) > 0))


def line_features(line: str, words: list[str], seen: bool) -> list[float]:
    chars = max(1, len(line))
    n = len(words)
    return [
        1.0,
        min(1.0, n / 12),
        float(n < 3),
        float(words[-1][-1] in ".!?:;\"'…»”" and not line.endswith("!!")),
        min(1.0, 4 * len(SYMBOLS(line)) / chars),
        max(0.0, len(UPPER(line)) / chars - 0.15) * 2,
        min(1.0, 2 * words.count("|") / n),
        max(0.0, 1 - len(set(words)) / n - 0.45) * 2 if n >= 8 else 0.0,
        float(seen),
        min(1.0, 2 * len(DIGIT(line)) / chars),
        float("http://" in line or "https://" in line or "www." in line),
    ]


def viterbi(score: np.ndarray, enter: float, leave: float) -> np.ndarray:
    """Best 0/1 sequence: `score` is earned by label 1 at each place, `enter` is paid for a step from 0 to 1, `leave` for one back."""
    n = len(score)
    if n == 0:
        return np.zeros(0, np.int8)
    back = np.zeros((n, 2), np.int8)
    zero, one = 0.0, float(score[0])
    for i in range(1, n):
        stay0, from1 = zero, one - leave
        stay1, from0 = one, zero - enter
        back[i, 0] = from1 > stay0
        back[i, 1] = stay1 >= from0
        zero, one = max(stay0, from1), max(stay1, from0) + float(score[i])
    labels = np.zeros(n, np.int8)
    labels[-1] = one >= zero
    for i in range(n - 1, 0, -1):
        labels[i - 1] = back[i, labels[i]]
    return labels


def label_lines(text: str | None, weights: np.ndarray = PRIOR) -> tuple[list[str], list[int], np.ndarray, int]:
    """Lines with a word, their word counts, their labels (1: content), and how many repeat an earlier line."""
    lines, counts, rows, seen, dup = [], [], [], set(), 0
    for line in (text or "").split("\n"):
        words = SPLIT(line)
        if not words:
            continue
        again = line in seen
        dup += again
        seen.add(line)
        lines.append(line)
        counts.append(len(words))
        rows.append(line_features(line, words, again))
    if not rows:
        return [], [], np.zeros(0, np.int8), 0
    return lines, counts, viterbi(np.asarray(rows) @ weights[:-2], float(weights[-2]), float(weights[-1])), dup


def fit(sequences: list[tuple[np.ndarray, np.ndarray]], steps: int = 300, rate: float = 0.1, ridge: float = 1e-3) -> np.ndarray:
    """Maximum-likelihood weights from (feature matrix, 0/1 labels) sequences, by forward-backward and Adam.

    The sequences are laid side by side, padded to the longest."""
    sequences = [(x, np.asarray(y)) for x, y in sequences if len(x)]
    k, longest, n_seq = sequences[0][0].shape[1], max(len(x) for x, _ in sequences), len(sequences)
    x, y, there = np.zeros((n_seq, longest, k)), np.zeros((n_seq, longest)), np.zeros((n_seq, longest), bool)
    for i, (xs, ys) in enumerate(sequences):
        x[i, : len(xs)], y[i, : len(ys)], there[i, : len(xs)] = xs, ys, True
    pair = there[:, 1:]
    entered, left = (np.count_nonzero(pair & (y[:, 1:] == b) & (y[:, :-1] == 1 - b)) for b in (1, 0))
    w, m, v = np.zeros(k + 2), np.zeros(k + 2), np.zeros(k + 2)
    for t in range(1, steps + 1):
        p, enter, leave = marginals(x @ w[:-2], w[-2], w[-1], there)
        grad = ridge * w
        grad[:-2] += np.einsum("snk,sn->k", x, np.where(there, p - y, 0)) / n_seq
        grad[-2:] += np.array([entered - enter, left - leave]) / n_seq
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        w = w - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return w


def marginals(score: np.ndarray, enter: float, leave: float, there: np.ndarray) -> tuple[np.ndarray, float, float]:
    """For sequences side by side: P(label 1) at each place, and the expected numbers of steps into and out of label 1."""
    n = score.shape[1]
    log_t = np.array([[0.0, -enter], [-leave, 0.0]])
    emit = np.stack([np.zeros_like(score), np.where(there, score, 0)], axis=2)
    ahead, behind = np.zeros_like(emit), np.zeros_like(emit)
    ahead[:, 0] = emit[:, 0]
    for i in range(1, n):
        new = np.logaddexp(ahead[:, i - 1, :1] + log_t[0], ahead[:, i - 1, 1:] + log_t[1]) + emit[:, i]
        ahead[:, i] = np.where(there[:, i, None], new, ahead[:, i - 1])
    for i in range(n - 2, -1, -1):
        after = emit[:, i + 1] + behind[:, i + 1]
        new = np.logaddexp(after[:, :1] + log_t[:, 0], after[:, 1:] + log_t[:, 1])
        behind[:, i] = np.where(there[:, i + 1, None], new, 0)
    z = np.logaddexp(ahead[:, -1, 0], ahead[:, -1, 1])[:, None]
    after = emit[:, 1:] + behind[:, 1:]
    pair = there[:, 1:]
    entered = np.exp(ahead[:, :-1, 0] - enter + after[:, :, 1] - z)[pair].sum()
    left = np.exp(ahead[:, :-1, 1] - leave + after[:, :, 0] - z)[pair].sum()
    return np.where(there, np.exp(ahead[:, :, 1] + behind[:, :, 1] - z), 0), float(entered), float(left)


def page_sequences(pages: DataFrame, id_col: str = "page_id", html_col: str = "html", sample_pages: int = SAMPLE_PAGES) -> list[tuple[np.ndarray, np.ndarray]]:
    """(features, labels) of the blocks of a bounded sample of pages; pages with one kind of block only teach nothing of changes and stay out."""
    from ajx.llm.html_text import decide, read_blocks

    known = pages.filter(F.col(id_col).isNotNull() & F.col(html_col).isNotNull()).select(F.col(id_col).alias("i"), F.col(html_col).alias("h"))
    share = min(1.0, sample_pages / max(1, known.select("i").count()))
    some = known.filter(F.pmod(F.xxhash64("i", F.lit(17)), F.lit(1_000_000)) < share * 1_000_000)

    def features(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for i, page in zip(batch["i"], batch["h"]):
                blocks = read_blocks(page)
                xs, ys, seen = [], [], set()
                for b, good in zip(blocks, decide(blocks)):
                    if words := SPLIT(b.text):
                        xs += line_features(b.text, words, b.text in seen)
                        ys.append(float(good))
                        seen.add(b.text)
                if 0 < sum(ys) < len(ys):
                    rows.append((str(i), xs, ys))
            yield pd.DataFrame(rows, columns=["i", "xs", "ys"])

    found = some.mapInPandas(features, "i string, xs array<double>, ys array<double>").collect()
    found.sort(key=lambda r: r["i"])
    return [(np.array(r["xs"]).reshape(len(r["ys"]), len(FEATURES)), np.array(r["ys"])) for r in found]


def labelled_sample(docs: DataFrame, labels: DataFrame, sample_docs: int = SAMPLE_DOCS) -> DataFrame:
    """(doc_id, text, y): labelled documents outside the held-out fold, about sample_docs of either label.  The sample is drawn
    from the labels and broadcast, so no text is shuffled; documents of both labels stay out."""
    one = labels.filter(F.col("doc_id").isNotNull() & F.col("quality").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.min("quality").alias("y"), F.max("quality").alias("y1"))
    one = one.filter("y = y1").select("doc_id", "y")
    rates = {r["y"]: min(1.0, sample_docs / r["count"]) for r in one.groupBy("y").count().collect() if r["y"] in (0, 1)}
    draw = F.pmod(F.xxhash64("doc_id", F.lit(19)), F.lit(1_000_000))
    wanted = F.lit(False)
    for y, rate in rates.items():
        wanted = wanted | ((F.col("y") == y) & (draw < rate * 1_000_000))
    return docs.select("doc_id", "text").join(F.broadcast(one.filter(wanted)), "doc_id")


def document_sequences(docs: DataFrame, labels: DataFrame, sample_docs: int = SAMPLE_DOCS, most_lines: int = 100) -> list[tuple[np.ndarray, np.ndarray]]:
    """(features, labels) of the lines of a bounded sample of labelled documents (`labelled_sample`); every line has its document's
    label.  Documents of more lines than most_lines and of fewer words than the base rule asks stay out."""
    some = labelled_sample(docs, labels, sample_docs).filter(F.size(F.split("text", "\n")) <= most_lines)

    def features(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for i, text, y in zip(batch["doc_id"], batch["text"], batch["y"]):
                xs, seen = [], set()
                if len(SPLIT(text)) < MIN_WORDS:
                    continue
                for line in text.split("\n"):
                    if words := SPLIT(line):
                        xs += line_features(line, words, line in seen)
                        seen.add(line)
                rows.append((str(i), xs, float(y)))
            yield pd.DataFrame(rows, columns=["i", "xs", "y"])

    found = sorted(some.mapInPandas(features, "i string, xs array<double>, y double").collect(), key=lambda r: (r["i"], r["y"]))
    xs = [(np.array(r["xs"]).reshape(-1, len(FEATURES)), r["y"]) for r in found]
    return [(x, np.full(len(x), y)) for x, y in xs]


def trained(sequences: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """The mean of PRIOR and the weights that the sequences teach; PRIOR without sequences."""
    return (PRIOR + fit(sequences, steps=150)) / 2 if sequences else PRIOR


def document_figures(text: str | None, weights: np.ndarray = PRIOR) -> tuple:
    text = text or ""
    words = SPLIT(text)
    n = len(words)
    repeats = repeated_words(words)
    lines, counts, labels, dup = label_lines(text, weights)
    content = int(np.dot(counts, labels)) if n else 0
    failed = n < MIN_WORDS or 100 * repeats > REPEAT_SHARE * n
    return n, sum(map(len, words)), len(SYMBOLS(text)), dup, repeats, failed, content


def quality_by_lines(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", weights: np.ndarray = PRIOR, least_share: float = 0.5
) -> DataFrame:
    """One row per document: the base figures, the content share and the verdict."""
    id_type = docs.schema[id_col].dataType.simpleString()

    def decode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = [document_figures(t, weights) for t in batch["text"]]
            out = pd.DataFrame(
                rows,
                columns=["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "content_words"],
            ).astype({"base_failed": bool})
            out.insert(0, "id", batch["id"].array)
            out["content_share"] = out["content_words"] / out["n_words"].clip(lower=1)
            out["kept"] = ~out["base_failed"] & (out["content_share"] >= least_share)
            yield out.drop(columns="content_words")

    schema = (
        f"id {id_type}, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
        "base_failed boolean, content_share double, kept boolean"
    )
    slim = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    return slim.mapInPandas(decode, schema).withColumnRenamed("id", id_col)


def op6_line_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    sequences = document_sequences(docs, table(spark, sf_dir, "labels")) + page_sequences(table(spark, sf_dir, "pages"))
    return quality_by_lines(docs, weights=trained(sequences))
