"""Benchmark decontamination by the q-gram lemma and banded alignment.

A document is contaminated by a benchmark item if a window of the item, at least
`coverage` of its length (at least `least` characters, or all of a shorter item), occurs
in it with at most `error` edits a character.  Texts are compared in lower case with white
space collapsed.

If a window of L characters occurs with e edits, at least L + 1 - q (e + 1) of its q-grams
occur too, on diagonals (place in the document minus place in the item) that differ by at
most e.  Shared q-grams are counted in diagonal bands of twice the width needed, each
overlapping half of the next, so that some band holds them all.  Bands below the bound are
left out; for the others an alignment restricted to the band's diagonals decides.

The items are a stated query set: they go to the executors in blocks of at most about
`block_chars` characters, one scan of the documents a block.  Null text and null items
match nothing; items shorter than q characters are ignored.  Every document row gets a result row.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ajx.llm.common import table

Q, ERROR, COVERAGE, LEAST = 10, 0.06, 0.6, 60
BASE = np.uint64(0x9E3779B97F4A7C15)
SHIFT = 43  # 2**21 filter bits


def normal(text: str | None) -> str:
    return " ".join((text or "").lower().split())


def codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)


def gram_hashes(chars: np.ndarray, q: int) -> np.ndarray:
    """Polynomial hashes of all q-grams, put together from runs of doubled length."""
    n = len(chars) - q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        out, width, power, run, step = None, 0, chars, 1, BASE
        rest = q
        while rest:
            if rest & 1:
                if out is None:
                    out, width = power[: len(power)].copy(), run
                else:
                    k = min(len(out), len(power) - width)
                    out, width = out[:k] * step + power[width : width + k], width + run
            rest >>= 1
            if rest:
                power = power[: len(power) - run] * step + power[run:]
                run, step = 2 * run, step * step
        return out[:n] * BASE


class Items:
    """The q-grams of a block of items, sorted, with their places."""

    def __init__(self, rows: list[tuple[int, str]], q: int = Q, error: float = ERROR, coverage: float = COVERAGE, least: int = LEAST):
        self.q, self.error = q, error
        self.ids, self.chars = [], []
        for item_id, text in rows:
            chars = codes(normal(text))
            if len(chars) >= q:
                self.ids.append(item_id)
                self.chars.append(chars)
        sizes = np.array([len(c) for c in self.chars], np.int64)
        self.window = np.minimum(sizes, np.maximum(least, np.ceil(coverage * sizes).astype(np.int64)))
        self.edits = np.minimum((error * self.window).astype(np.int64), (self.window - q) // q)
        self.bound = self.window + 1 - q * (self.edits + 1)
        self.half = int(self.edits.max(initial=0)) + 1
        hashes = [gram_hashes(c, q) for c in self.chars]
        owner = np.repeat(np.arange(len(hashes)), [len(h) for h in hashes])
        place = np.concatenate([np.arange(len(h)) for h in hashes]) if hashes else np.zeros(0, np.int64)
        flat = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
        order = np.argsort(flat, kind="stable")
        self.owner, self.place = owner[order], place[order]
        self.grams, self.first = np.unique(flat[order], return_index=True)
        self.first = np.append(self.first, len(flat))
        self.filter = np.zeros(1 << (64 - SHIFT), bool)
        self.filter[(self.grams >> np.uint64(SHIFT)).astype(np.int64)] = True

    def shared(self, chars: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(item, place in item, place in text) of every shared q-gram."""
        h = gram_hashes(chars, self.q)
        at = np.flatnonzero(self.filter[(h >> np.uint64(SHIFT)).astype(np.int64)])
        if not len(at) or not len(self.grams):
            return (np.zeros(0, np.int64),) * 3
        slot = np.searchsorted(self.grams, h[at])
        slot[slot == len(self.grams)] = 0
        same = self.grams[slot] == h[at]
        at, slot = at[same], slot[same]
        many = self.first[slot + 1] - self.first[slot]
        total = int(many.sum())
        ends = np.cumsum(many)
        pick = np.arange(total) - np.repeat(ends - many, many) + np.repeat(self.first[slot], many)
        return self.owner[pick], self.place[pick], np.repeat(at, many)


def banded_distance(window: np.ndarray, text: np.ndarray, low: int, high: int, most: int) -> int:
    """Least edits between the window and any stretch of the text that starts on diagonals low..high, over
    alignments that stay on those diagonals; most + 1 if there are more."""
    m, width = len(window), high - low + 1
    big = m + len(text) + 1
    offsets = np.arange(width)
    starts = low + offsets
    row = np.where((starts >= 0) & (starts <= len(text)), 0, big)
    padded = np.concatenate([text, np.zeros(1, text.dtype)])
    for i in range(m):
        j = i + low + offsets  # the text's character met by a diagonal step
        ok = (j >= 0) & (j < len(text))
        match = padded[np.where(ok, j, len(text))] == window[i]
        diagonal = np.where(ok, row + ~match, big)
        above = np.append(row[1:], big) + 1  # the window's character has no partner
        best = np.minimum(diagonal, above)
        best[(j + 1 < 0) | (j + 1 > len(text))] = big
        row = np.minimum.accumulate(best - offsets) + offsets  # text characters without partner
        if row.min() > most:
            return most + 1
    return int(row.min())


def contaminants(chars: np.ndarray, items: Items, bounds: np.ndarray) -> list[tuple[int, int]]:
    """(text number, item number) for texts laid end to end; bounds: where each text starts, and the end."""
    owner, place, at = items.shared(chars)
    if not len(at):
        return []
    text = np.searchsorted(bounds, at, side="right") - 1
    inside = at + items.q <= bounds[text + 1]
    owner, place, at, text = owner[inside], place[inside], at[inside], text[inside]
    n_items = len(items.ids)
    pair = text * n_items + owner
    keys, inverse, counts = np.unique(pair, return_inverse=True, return_counts=True)
    enough = (counts >= items.bound[keys % n_items])[inverse]
    owner, place, at, pair = owner[enough], place[enough], at[enough], pair[enough]
    if not len(at):
        return []
    diagonal = at - bounds[pair // n_items] - place + (1 << 30)
    found: set[int] = set()
    band = diagonal // items.half
    order = np.lexsort((band, pair))
    owner, place, pair, diagonal, band = owner[order], place[order], pair[order], diagonal[order], band[order]
    cuts = np.flatnonzero(np.concatenate(([True], (pair[1:] != pair[:-1]) | (band[1:] != band[:-1]), [True])))
    for i in range(len(cuts) - 1):
        a, b = cuts[i], cuts[i + 1]
        p = int(pair[a])
        if p in found:
            continue
        if i + 2 < len(cuts) and pair[b] == p and band[b] == band[a] + 1:
            b = cuts[i + 2]  # this half band and the next
        k = int(owner[a])
        if b - a < items.bound[k]:
            continue
        t = p // n_items
        whole = chars[bounds[t] : bounds[t + 1]]
        low = int(band[a]) * items.half - (1 << 30)
        if verified(items, k, np.sort(place[a:b]), whole, low - items.half, low + 3 * items.half):
            found.add(p)
    return [(p // n_items, p % n_items) for p in sorted(found)]


def verified(items: Items, k: int, places: np.ndarray, text: np.ndarray, low: int, high: int) -> bool:
    """Whether some window of item k with enough shared q-grams aligns within the budget."""
    length, most, item = int(items.window[k]), int(items.edits[k]), items.chars[k]
    starts = np.arange(len(item) - length + 1)
    grams = np.searchsorted(places, starts + length - items.q, side="right") - np.searchsorted(places, starts, side="left")
    order = starts[np.argsort(-grams, kind="stable")]
    for s in order[: int((grams >= items.bound[k]).sum())]:
        left, right = max(0, int(s) + low - most), int(s) + length + high + most
        if left >= len(text) or right <= 0:
            continue
        shift = int(s) - left
        if banded_distance(item[s : s + length], text[left:right], low + shift, high + shift, most) <= most:
            return True
    return False


def scan(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", block_chars: int = 32_000_000, chunk: int = 1 << 20, **limits) -> DataFrame:
    """One row per document row: id_col, contaminated, items (sorted ids of the items found)."""
    known = items.filter(F.col(item_text).isNotNull() & F.col(item_col).isNotNull()).select(F.col(item_col).cast("long").alias("i"), F.col(item_text).alias("t"))
    total = known.agg(F.coalesce(F.sum(F.length("t")), F.lit(0))).first()[0]
    n_blocks = max(1, -(-int(total) // block_chars))
    id_type = docs.schema[id_col].dataType.simpleString()
    out = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.array().cast("array<long>").alias("items"))
    for block in range(n_blocks):
        part = known.filter(F.pmod(F.xxhash64("i"), F.lit(n_blocks)) == block) if n_blocks > 1 else known
        shared = docs.sparkSession.sparkContext.broadcast(sorted((r["i"], r["t"]) for r in part.collect()))

        def find(batches: Iterator[pd.DataFrame], shared=shared) -> Iterator[pd.DataFrame]:
            index = Items(shared.value, **limits)
            for batch in batches:
                hits: list[list[int]] = [list(x) for x in batch["items"]]
                texts = [normal(t) for t in batch["text"]]
                start = 0
                while start < len(texts):
                    stop, size = start, 0
                    while stop < len(texts) and (stop == start or size + len(texts[stop]) <= chunk):
                        size += len(texts[stop]) + 1
                        stop += 1
                    chars = codes("\n".join(texts[start:stop]) + "\n")
                    ends = np.cumsum([0] + [len(t) + 1 for t in texts[start:stop]])
                    for t, k in contaminants(chars, index, ends):
                        hits[start + t].append(index.ids[k])
                    start = stop
                out = pd.DataFrame({"id": batch["id"].array, "text": batch["text"].array})
                out["items"] = [sorted(set(h)) for h in hits]
                yield out if keep_text else out.drop(columns="text")

        keep_text = block + 1 < n_blocks
        schema = f"id {id_type}, {'text string, ' if keep_text else ''}items array<long>"
        out = out.mapInPandas(find, schema)
    return out.select(F.col("id").alias(id_col), (F.size("items") > 0).alias("contaminated"), "items")


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = scan(docs, table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "contaminated", F.size("items").cast("long").alias("n_items"), F.array_join(F.col("items").cast("array<string>"), ",").alias("items"))
