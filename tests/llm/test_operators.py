"""Training-data operators against brute force and on edge cases."""

import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from ajx.llm import components, decontaminate, html_text, langid, line_crf, line_dedup, mixing, rule_ensemble, secrets, simhash, url_filter

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    odd = [(9001, None, None, None, None), (9002, "", "en", "a", 0), (9003, "x " * 30000, "en", "a", 60000), (9004, "one two", "en", None, 7), (9004, "one two", "en", None, 7)]
    return spark.read.parquet(f"{SF}/documents.parquet").unionByName(spark.createDataFrame(odd, DOCS)).withColumn("extra", F.lit(1))


def test_components(spark):
    pairs = [(i, i + 1) for i in range(0, 40)] + [(100, 101), (101, 102), (7, 7)]
    out = {r["vertex"]: r["component"] for r in components.connected_components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert out == {i: 0 for i in range(41)} | {100: 100, 101: 100, 102: 100}
    assert components.connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_simhash_links_are_complete(spark):
    rng = np.random.default_rng(0)
    base = rng.integers(0, 2**63, 150, dtype=np.int64)
    near = [int(b) ^ sum(1 << int(k) for k in rng.choice(63, rng.integers(1, 7), replace=False)) for b in base]
    values = sorted({*map(int, base), *near, 0, -1})
    links = {(r["a"], r["b"]) for r in simhash.fingerprint_links(spark.createDataFrame([(v,) for v in values], "fp long")).collect()}
    expected = {(a, b) for i, a in enumerate(values) for b in values[i + 1 :] if ((a ^ b) & (2**64 - 1)).bit_count() <= 4}
    assert links == expected


def test_simhash_classes(spark, docs):
    rows = simhash.near_duplicate_classes(docs).collect()
    assert len(rows) == docs.count()
    for r in rows:
        assert r["component_id"] <= r["doc_id"]
    assert len({r["component_id"] for r in rows if r["doc_id"] in (9001, 9002)}) == 1
    assert simhash.text_fingerprint("a b c d e") != simhash.text_fingerprint("a b c d f")
    assert simhash.text_fingerprint("A b  c\td e") == simhash.text_fingerprint("a B c d e")


def test_secret_scan(spark, docs):
    rows = secrets.scan_secrets(docs).select("text", "secret_spans").collect()
    assign = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
    for r in rows:
        t = r["text"] or ""
        base = [("assign", m.start(), m.end()) for m in assign.finditer(t) if len(m[2]) >= 8]
        base += [("hex", m.start(), m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 32]
        base += [("access", m.start(), m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 16]
        assert sorted(base) == sorted((s["kind"], s["start"], s["end"]) for s in r["secret_spans"] if s["kind"] != "entropy")
    own = "é key Zk3vQ9xT7pLm2RbN8wYc4HdJ6sFg1A end, secret: token = abcdefgh12, AAAAAAAAAAAAAAAAAAAAAAAAAAAAAAA1"
    (one,) = secrets.scan_secrets(spark.createDataFrame([(own,)], "text string")).collect()
    assert [(s["kind"], s["hit"]) for s in one["secret_spans"]] == [("entropy", "Zk3vQ9xT7pLm2RbN8wYc4HdJ6sFg1A")]


def test_window_entropy_is_the_window_maximum(spark):
    s, alphabet, w = "aabbccddeeff00112233aaaabbbb", "0123456789abcdef", 8

    def entropy(x):
        return -sum(c / w * np.log2(c / w) for c in Counter(x).values())

    df = spark.createDataFrame([(s,)], "t string").select(secrets.window_entropy(F.col("t"), alphabet, w).alias("h"))
    assert df.first()["h"] == pytest.approx(max(entropy(s[i : i + w]) for i in range(len(s) - w + 1)))


def test_line_dedup_brute_force(spark, docs):
    gone = {r["doc_id"]: r["removed"] for r in line_dedup.dedup_lines(docs).collect()}
    lines = []
    for r in sorted(docs.select("doc_id", "text").distinct().collect(), key=lambda r: r["doc_id"]):
        lines += [(r["doc_id"], i, frozenset(x.split())) for i, x in enumerate((r["text"] or "").split("\n")) if r["text"] is not None and x.split()]
    expected, seen = {}, []
    for d, i, ws in lines:
        if any(9 * len(ws & o) >= 4 * (len(ws) + len(o)) for o in seen):
            expected.setdefault(d, []).append(i)
        seen.append(ws)
    assert gone == expected
    kept = line_dedup.without_lines(docs, line_dedup.dedup_lines(docs))
    assert kept.count() == docs.count() and kept.filter("doc_id = 9001 and text is null").count() == 1


def test_mixing(spark, docs):
    rows = mixing.mix(docs).collect()
    assert len(rows) == docs.count() and all(0 <= r["taken"] <= 2 * r["size"] for r in rows)
    by = {}
    for r in rows:
        t = by.setdefault(r["source"], [0, 0, r["target"]])
        t[0], t[1] = t[0] + r["size"], t[1] + r["taken"]
    assert sum(t[2] for t in by.values()) == pytest.approx(1.5 * sum(t[0] for t in by.values()))
    largest = max(r["size"] for r in rows)
    assert all(abs(t[1] - t[2]) <= largest for t in by.values())
    assert sorted(map(tuple, rows), key=str) == sorted(map(tuple, mixing.mix(docs).collect()), key=str)
    assert mixing.water_fill([10, 100, 0], [3, 1, 2], 90, 2) == [20.0, 70.0, 0.0]
    assert mixing.mix(docs.limit(0)).count() == 0


def test_line_crf():
    text = "The sun rose over the hills and birds sang.\nMENU | HOME | LOGIN | HELP\nIt was a good day for a walk in the park."
    _, _, labels, dup = line_crf.label_lines(text)
    assert labels.tolist() == [1, 0, 1] and dup == 0
    rng = np.random.default_rng(1)
    for _ in range(20):
        score, enter, leave = rng.normal(size=7), *abs(rng.normal(size=2))
        cost = lambda ys: sum({(0, 1): enter, (1, 0): leave}.get(ab, 0) for ab in zip(ys, ys[1:]))
        every = [[(k >> i) & 1 for i in range(7)] for k in range(128)]
        value = [sum(s for s, y in zip(score, ys) if y) - cost(ys) for ys in every]
        assert line_crf.viterbi(score, enter, leave).tolist() == every[int(np.argmax(value))]
        p, into, out = line_crf.marginals(np.vstack([score, score]), enter, leave, np.array([[True] * 7, [True] * 4 + [False] * 3]))
        weight = np.exp(value) / np.exp(value).sum()
        assert np.allclose(p[0], weight @ np.array(every)) and not p[1, 4:].any()
    words = "a b c d e f g h a b c d e f g h z".split()
    assert line_crf.repeated_words(words) == 16 and line_crf.repeated_words(words[:9]) == 0
    x = [np.c_[np.ones(6), rng.normal(size=6)] for _ in range(30)]
    w = line_crf.fit([(a, (a[:, 1] > 0).astype(float)) for a in x], steps=150)
    assert w[1] > 1
    assert line_crf.document_figures(None)[0] == 0 and line_crf.document_figures(None)[5]


def test_language_id(spark):
    rows = [(i, "the cat and the dog of the house" if i % 2 else "le chat et le chien de la maison", "en" if i % 2 else "fr") for i in range(60)]
    d = spark.createDataFrame([*rows, (100, "12 34", None), (101, None, None), (102, "dogs", None), (103, "chiens", None)], "doc_id long, text string, lang string")
    out = {r["doc_id"]: r["lang_pred"] for r in langid.identify(d, langid.fit(d), ["doc_id"]).collect()}
    assert out[100] == out[101] == "und" and out[102] == "en" and out[103] == "fr" and all(out[i] == lang for i, _, lang in rows)
    empty = d.limit(0)
    assert langid.identify(d.limit(1), langid.fit(empty), ["doc_id"]).first()["lang_pred"] == "und"


def test_rule_ensemble(spark):
    rng = np.random.default_rng(2)
    x = rng.random((600, 3))
    y = ((x[:, 0] > 0.5) & (x[:, 1] <= 0.7)).astype(float)
    model = rule_ensemble.fit_rules(x, y, ["a", "b", "c"])
    df = spark.createDataFrame([tuple(map(float, r)) for r in x], "a double, b double, c double").select(F.struct("a", "b", "c").alias("stats"))
    score = np.array([r["s"] for r in df.select(model.score(F.col("stats")).alias("s")).collect()])
    assert ((score > 0.5) == (y > 0)).mean() > 0.97 and 0 < len(model.rules) < 60
    assert rule_ensemble.fit_rules(x[:0], y[:0], ["a", "b", "c"]).rules == []
    out = rule_ensemble.score_quality(spark.createDataFrame([(1, None), (2, "")], "doc_id long, text string"), rule_ensemble.RuleModel(["log_words"], 0.0, []), ["doc_id"])
    assert [r["score"] for r in out.collect()] == [0.5, 0.5]


def test_html():
    page = """<html><head><title>T</title><style>p{}</style></head><body><nav><a href=x>Home</a></nav><div class="cookie-notice">We use cookies on this site for you.</div>
    <article><h1>Head</h1><p>First &amp; <b>bold</b> text<br>of it.<p>Second, with the rest of the story.</article><section id=comments><p>Nice post, I liked it and the rest of you should too.</p></section><footer>(c)</footer>"""
    assert html_text.extract_text(page) == "Head\n\nFirst & bold text of it.\n\nSecond, with the rest of the story."
    assert html_text.extract_text(None) == "" and html_text.extract_text("<p") == ""


def test_decontamination(spark):
    item = "the quick brown fox jumps over the lazy dog while seven wizards quietly boxed up five dozen liquor jugs"
    near = item.replace("brown", "brawn").replace("dozen", "dozn")
    other = "entirely different words about nothing that is shared with any benchmark item at all, none of it " * 3
    d = spark.createDataFrame([(1, "x " * 200 + item.upper() + " y" * 50), (2, other), (3, other + near), (4, None), (5, item[:40])], "doc_id long, text string")
    items = spark.createDataFrame([(7, item), (8, None), (9, "abc")], "item_id long, text string")
    out = {r["doc_id"]: list(r["items"]) for r in decontaminate.scan(d, items).collect()}
    assert out == {1: [7], 2: [], 3: [7], 4: [], 5: []}
    assert {r["doc_id"]: list(r["items"]) for r in decontaminate.scan(d, items, block_chars=50).collect()} == out


def test_url_filter(spark):
    events = spark.createDataFrame([("bad.com", "add", 10), ("bad.com", "add", 12), ("bad.com", "remove", 20), ("bad.com", "add", 30)], "key string, action string, day int")
    got = {(r["since"], r["until"]) for r in url_filter.intervals(events).collect()}
    assert got == {(10, 20), (30, None)}
    caps = spark.createDataFrame([(1, "http://www.Bad.com/x", 10), (2, "http://bad.com", 20), (3, "https://bad.com:80/", 31), (4, "http://notbad.com", 15), (5, None, 15), (6, "junk", 15), (7, "http://bad.com", None)], "i int, url string, fetch_day int")
    out = {r["i"]: r["blocked"] for r in url_filter.blocked_captures(caps, events).collect()}
    assert out == {1: True, 2: False, 3: True, 4: False, 5: False, 6: False, 7: False}


def test_pipeline(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    counts = [docs.count()]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF)
        assert docs.columns == list(corpus_pipeline.COLUMNS)
        counts.append(docs.count())
    assert counts == sorted(counts, reverse=True) and counts[-1] > 0.7 * counts[0]
