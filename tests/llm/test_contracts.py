"""The operators against plain versions of their contracts, and on odd tables."""

import hashlib
import re
import time
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from ajx.llm import decontaminate, html_text, langid, line_crf, line_dedup, mixing, secrets, simhash, url_filter
from ajx.llm.registry import QUERIES

SF = "/root/testdata/sf0.001"
WORDS = re.compile(r"[^\x20\x09-\x0D]+").findall
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def texts(spark):
    return {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()}


@pytest.mark.parametrize("page", ["<a x=" * 200_000, '<a "' * 250_000, "<div>" * 100_000 + "</p></span>" * 40_000, "<script>" + "</script " * 100_000])
def test_broken_markup_takes_linear_time(page):
    start = time.process_time()
    html_text.extract_text(page)
    assert time.process_time() - start < 6  # 1 MB; a few tenths of a second here


def test_html_keeps_all_of_the_article():
    story = "This is the first part of the story, and it has all of the words that a reader of it would expect."
    page = f"<nav>Menu of the site and all of its parts for you</nav><article><p class='tags'>{story}</p><div class='share'>{story}</div><p>a &lt; b &amp; c\n is\tso {story}</p></article><footer>{story}</footer>"
    assert html_text.extract_text(page) == f"{story}\n\n{story}\n\na < b & c is so {story}"
    assert html_text.extract_text(None) == html_text.extract_text("") == ""


def test_url_filter_keeps_columns(spark):
    rows = spark.createDataFrame([(1, "http://a.example/x", 5, "h1", "s1", "d1", "k"), (2, None, 5, "h2", "s2", "d2", "k")], "i int, url string, fetch_day int, h string, s string, d string, key string")
    events = spark.createDataFrame([("a.example", "add", 4)], "key string, action string, day int")
    out = {r["i"]: r for r in url_filter.blocked_captures(rows, events).collect()}
    assert [out[1][c] for c in ("h", "s", "d", "key", "blocked")] == ["h1", "s1", "d1", "k", True] and not out[2]["blocked"]
    assert not url_filter.blocked_captures(rows, events.limit(0)).filter("blocked").count()


def test_small_languages_are_learned(spark):
    rows = [(1, "hello world", "en"), (2, "bonjour monde", "fr"), (3, "hello", "en")]
    assert all(zlib.crc32(str(i).encode()) % 5 for i, _, _ in rows)
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    out = {r["doc_id"]: r["lang_pred"] for r in langid.identify(docs, langid.fit(docs), ["doc_id", "lang"]).collect()}
    assert out == {1: "en", 2: "fr", 3: "en"}


def test_line_figures_by_hand(spark, texts):
    docs = spark.createDataFrame([*texts.items(), (-1, None), (-2, "a\na\n \nb a")], "doc_id long, text string")
    for r in line_crf.quality_by_lines(docs).collect():
        text = texts.get(r["doc_id"], {-1: "", -2: "a\na\n \nb a"}.get(r["doc_id"])) or ""
        words = WORDS(text)
        windows = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
        often = {w for w, n in Counter(windows).items() if n > 1}
        covered = {i + k for i, w in enumerate(windows) if w in often for k in range(8)}
        lines = [x for x in text.split("\n") if WORDS(x)]
        want = (len(words), sum(map(len, words)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered))
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want
        failed = len(words) < 20 or 100 * len(covered) > 30 * len(words)
        assert r["base_failed"] == failed and not (failed and r["kept"])


def test_mixing_targets_by_hand(spark, texts):
    rows = {r["doc_id"]: r for r in QUERIES["op7_mixing"](spark, SF).collect()}
    source = {r["doc_id"]: r["source"] for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "source").collect()}
    size = {i: len(WORDS(t or "")) for i, t in texts.items()}
    of = Counter()
    for i, n in size.items():
        of[source[i]] += n
    names = sorted(of, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(names)}
    target, left, open_ = {}, 1.5 * sum(of.values()), list(names)
    while open_:
        full = [s for s in open_ if left * weight[s] / sum(weight[x] for x in open_) > 2 * of[s]]
        if not full:
            target |= {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
            break
        target |= {s: 2 * of[s] for s in full}
        left -= sum(2 * of[s] for s in full)
        open_ = [s for s in open_ if s not in full]
    got = Counter()
    for i, r in rows.items():
        assert r["size"] == size[i] and r["source_size"] == of[source[i]] and abs(r["target"] - target[source[i]]) < 1e-6 * (1 + target[source[i]])
        assert r["taken"] <= 2 * size[i] and (size[i] == 0 or r["taken"] % size[i] == 0)
        got[source[i]] += r["taken"]
    assert all(abs(got[s] - target[s]) <= 2 * max([n for i, n in size.items() if source[i] == s]) for s in names)
    assert rows == {r["doc_id"]: r for r in QUERIES["op7_mixing"](spark, SF).collect()}


def test_mixing_splits_hot_sizes(spark):
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "").otherwise("a b c").alias("text"), F.when(F.col("id") < 2500, "x").alias("source"))
    out = mixing.mix(docs, salts=4, cell_rows=20)
    sums = {r["source"]: (r["t"], r["taken"]) for r in out.groupBy("source").agg(F.first("target").alias("t"), F.sum("taken").alias("taken")).collect()}
    assert out.count() == 3000 and all(abs(t - taken) <= 6 for t, taken in sums.values())


def test_secret_spans_by_hand(spark, texts):
    rules = [
        ("assign", r"(?i:(?:password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 8, 1),
        ("access", r"AKIA[A-Z0-9]+", 16, 0), ("hex", r"[0-9a-f]+", 32, 0),
    ]
    for r in QUERIES["op8_secret_scan"](spark, SF).collect():
        hits = [(m.start(), k, name, m.end()) for k, (name, p, least, g) in enumerate(rules) for m in re.finditer(p, texts[r["doc_id"]] or "") if len(m[g]) >= least]
        joined = ",".join(f"{name}:{a}:{b}" for a, _, name, b in sorted(hits))
        assert r["base_sha256"] == hashlib.sha256(joined.encode()).hexdigest()
        counts = Counter(h[2] for h in hits)
        assert (r["n_assign"], r["n_access"], r["n_hex"]) == (counts["assign"], counts["access"], counts["hex"])
        assert set(filter(None, joined.split(","))) <= set(r["spans"].split(","))


def test_simhash_by_hand(spark, texts):
    prints = {}
    for i, t in texts.items():
        words = re.sub("[A-Z]", lambda m: m[0].lower(), t or "")
        words = WORDS(words)
        shingles = [" ".join(words[k : k + 4]) for k in range(max(1, len(words) - 3))] if words else []
        hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
        prints[i] = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes)) if hashes else 0
    ids = sorted(prints)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for k, i in enumerate(ids):
        for j in ids[:k]:
            if (prints[i] ^ prints[j]).bit_count() <= 4:
                a, b = sorted((find(i), find(j)))
                root[b] = a
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in QUERIES["op10_simhash"](spark, SF).collect()}
    assert got == {i: (f"{prints[i]:016x}", find(i)) for i in ids}


def least_edits(window, text):
    row = np.zeros(len(text) + 1, int)
    for c in window:
        new = np.empty_like(row)
        new[0] = row[0] + 1
        for j, d in enumerate(text):
            new[j + 1] = min(row[j] + (c != d), row[j + 1] + 1, new[j] + 1)
        row = new
    return row.min()


def test_decontamination_by_full_alignment(spark):
    rng = np.random.default_rng(2)
    letters = list("abcdefghij ")
    text = lambda n: "".join(rng.choice(letters, n)).strip()
    items = [(k, decontaminate.normal(text(90))) for k in range(4)]
    docs = []
    for k, item in items:
        for edits in (0, 2, 4, 5, 7, 9):
            part = list(item[: len(item) * 2 // 3])
            for at in rng.choice(len(part), edits, replace=False):
                part[at] = "z"
            docs.append((len(docs), f"{text(40)} q{''.join(part)}q {text(40)}"))
    docs.append((len(docs), text(300)))
    found = decontaminate.scan(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    got = {r["doc_id"]: r["items"] for r in found.collect()}
    index = decontaminate.Items(items)
    seen = set()
    for i, t in docs:
        t = decontaminate.normal(t)
        want = []
        for k, (item_id, item) in enumerate(items):
            size, most = int(index.window[k]), int(index.edits[k])
            if min(least_edits(item[s : s + size], t) for s in range(0, len(item) - size + 1)) <= most:
                want.append(item_id)
        seen.add(bool(want))
        assert got[i] == want, (i, got[i], want)
    assert seen == {True, False}


def test_repeated_ids_in_line_dedup(spark):
    a, b = "one two three four five\nalpha beta gamma", "one two three four five\nanother line here"
    docs = spark.createDataFrame([(1, a, "x"), (1, b, "y"), (2, a, "z"), (2, a, "z"), (None, a, "n"), (3, None, "t")], "doc_id long, text string, removed string")
    out = line_dedup.without_lines(docs, line_dedup.dedup_lines(docs)).collect()
    assert len(out) == 6 and {r["removed"] for r in out} == set("xyznt")
    first = sorted(r["text"] for r in out if r["doc_id"] == 1)
    assert sum(t.count("one two three four five") for t in first) == 1 and any("alpha" in t for t in first) and any("another" in t for t in first)
    assert [r["text"] for r in out if r["doc_id"] == 2] == ["", ""] and next(r["text"] for r in out if r["doc_id"] is None) == a


def test_rule_ensemble_on_held_out_rows(spark):
    out = QUERIES["op1_quality_rules"](spark, SF)
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    held = [(r["predicted"], labels[r["doc_id"]]) for r in out.filter("held_out").collect() if r["doc_id"] in labels]
    assert held and np.mean([a == b for a, b in held]) >= 0.9
    assert out.filter("score < 0 or score > 1 or score is null").count() == 0


def test_empty_tables(spark):
    docs = spark.createDataFrame([], DOCS)
    assert line_dedup.without_lines(docs, line_dedup.dedup_lines(docs)).count() == 0
    assert decontaminate.scan(docs, spark.createDataFrame([], "item_id long, text string")).count() == 0
    assert html_text.extract(spark.createDataFrame([], "page_id long, html string"), ["page_id"]).count() == 0
    assert line_crf.quality_by_lines(docs).count() == 0 and line_crf.trained([]) is line_crf.PRIOR
    assert mixing.mix(docs).count() == 0 and secrets.scan_secrets(docs).count() == 0
    assert langid.identify(docs, langid.fit(docs), ["doc_id"]).count() == 0
    assert simhash.near_duplicate_classes(docs).count() == 0 and simhash.keep_one_per_class(docs).count() == 0
