"""The training-data operators do the whole job: cases that a narrower rule misses."""

import numpy as np

from ajx.llm import html_text, secrets

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_near_duplicate_stage_against_brute_force(spark):
    import corpus_pipeline
    from ajx.llm.simhash import text_fingerprints

    rng = np.random.default_rng(3)
    texts = [None, "", "one two", "One  two", "one two three"]
    boiler = [f"b{k}" for k in range(40)]
    for _ in range(25):
        words = [f"w{k}" for k in rng.integers(0, 5000, rng.integers(100, 400))]
        texts.append(" ".join(words + boiler))
        for _ in range(4):
            copy = list(words)
            copy[rng.integers(len(words))] = f"e{rng.integers(0, 10**6)}"
            texts.append(" ".join(copy + boiler))
    prints = [[p & (1 << 64) - 1 for p in text_fingerprints(t, 5, corpus_pipeline.PRINTS)] for t in texts]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, a in enumerate(prints):
        for j in range(i):
            if any((p ^ q).bit_count() <= corpus_pipeline.MAX_BITS for p, q in zip(a, prints[j])):
                x, y = sorted((find(i), find(j)))
                root[y] = x
    expected = sorted(i for i in range(len(texts)) if find(i) == i)
    assert 25 < len(expected) < len(texts) - 90
    docs = spark.createDataFrame([(i, t, None, None, None) for i, t in enumerate(texts)], DOCS)
    assert sorted(r["doc_id"] for r in corpus_pipeline.simhash_dedup(spark, docs, "").collect()) == expected


def test_several_fingerprints_are_independent_and_find_more():
    from ajx.llm.simhash import text_fingerprint, text_fingerprints

    rng = np.random.default_rng(4)
    words = [f"w{k}" for k in rng.integers(0, 10**6, 300)]
    base = text_fingerprints(" ".join(words), 5, 8)
    assert len(set(base)) == 8 and base[0] == text_fingerprint(" ".join(words), 5)
    assert text_fingerprints("", 5, 3) == [0, 0, 0] and text_fingerprints(" ".join(words), 5, 3, block=7) == base[:3]
    first = some = other = 0
    for _ in range(200):
        copy = list(words)
        for at in rng.choice(300, 3, replace=False):  # some 15 of 296 shingles: Jaccard about 0.9
            copy[at] = f"e{rng.integers(10**6)}"
        apart = [((p ^ q) & (1 << 64) - 1).bit_count() for p, q in zip(base, text_fingerprints(" ".join(copy), 5, 8))]
        first, some = first + (apart[0] <= 5), some + (min(apart) <= 5)
        copy = [w if k % 25 else f"x{k}" for k, w in enumerate(copy)]  # some 75 of 296 shingles: Jaccard below 0.6
        apart = [((p ^ q) & (1 << 64) - 1).bit_count() for p, q in zip(base, text_fingerprints(" ".join(copy), 5, 8))]
        other += min(apart) <= 5
    assert some >= 180 and some > first and other <= 20


def test_entropy_finds_random_tokens_of_every_class(spark):
    rng = np.random.default_rng(5)
    low, digits = "abcdefghijklmnopqrstuvwxyz", "0123456789"
    up = low.upper()
    kinds = {
        "upper hex": digits + "ABCDEF", "mixed hex": digits + "abcdefABCDEF", "base32": up + "234567", "lower": low + digits,
        "base64": up + low + digits + "+/", "base64url": up + low + digits + "-_",
    }
    tokens = [(k, n, "".join(rng.choice(list(a), n))) for k, a in kinds.items() for n in (24, 32, 40) for _ in range(60)]
    rows = spark.createDataFrame([(k, n, t, f"see {t} there") for k, n, t in tokens], "k string, n int, t string, text string")
    found = {}
    for r in secrets.scan_secrets(rows).collect():
        # a hex run of 32 is of a base kind
        found.setdefault((r["k"], r["n"]), []).append(any(s["hit"] == r["t"] or s["kind"] == "hex" for s in r["secret_spans"]))
    assert {k: np.mean(v) for k, v in found.items() if np.mean(v) < 0.9} == {}


def test_entropy_beside_base_spans_and_plain_names(spark):
    token = "Zk3vQ9xT7pLm2RbN8wYc4HdJ6"
    rows = [
        (1, f"{'0123456789abcdef' * 2}-{token}"), (2, "a-long-article-slug-of-the-year-2024-part-two"), (3, "AAAAAAAAAAAAAAAAAAAAAAAA1a"),
        (4, "usr/share/doc/packages/python3/readme"), (5, None),
    ]
    got = {r["i"]: [(s["kind"], s["start"], s["end"]) for s in r["secret_spans"]] for r in secrets.scan_secrets(spark.createDataFrame(rows, "i int, text string")).collect()}
    assert got == {1: [("hex", 0, 32), ("entropy", 32, 58)], 2: [], 3: [], 4: [], 5: []}


def test_article_rejects_unclassed_boilerplate():
    story = "This is the first part of the story, and it has all of the words that a reader of it would expect."
    page = f"""<article><h1>Head</h1><p>{story}</p><p>Brief aside</p><p>{story}</p>
    <p>Facebook Twitter Email Print Pinterest Reddit WhatsApp LinkedIn Telegram Mastodon</p><p>Tags sports</p></article>"""
    assert html_text.extract_text(page) == f"Head\n\n{story}\n\nBrief aside\n\n{story}"
