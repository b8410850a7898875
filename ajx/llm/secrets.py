"""Secret scan: fixed patterns plus sliding-window entropy, all in DataFrame expressions.

Base kinds are fixed patterns.  The entropy kind looks at candidate strings (long runs
of token characters), moves a window over them for every character class, keeps the
counts of the characters in the window up to date by one addition and one removal per
step, and reports the candidate when some window's Shannon entropy passes the class's
threshold.  Candidates that an allow-list pattern matches are left out.

Positions are counted in code points, ends exclusive.  Null text is empty text and has
no spans; repeated rows each get their own result row.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ajx.llm.common import table

# The base patterns of the contract (letters of the key words in either case).
KEYWORDS = ("password", "passwd", "secret", "token", "api_?key")
ASSIGN_TAIL = r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = "AKIA[A-Z0-9]{12,}"
HEX = "[0-9a-f]{32,}"
MIN_ASSIGNED = 8

KINDS = ("assign", "access", "hex", "entropy")

LOWER, UPPER, DIGITS = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"

#: name, alphabet, window, entropy threshold in bits, and how: "fold" takes upper case as lower, "mixed" asks for both cases.
#: Thresholds lie where about 98 of 100 random strings of 24 characters pass; a small alphabet in a short window needs a lower one.
CLASSES = (
    ("hex", DIGITS + "abcdef", 20, 2.95, "fold"),
    ("lower", LOWER + DIGITS, 20, 3.5, ""),
    ("upper", UPPER + DIGITS, 20, 3.4, ""),  # base32 is a part of it
    ("base64", UPPER + LOWER + DIGITS + "+/-_", 20, 3.75, "mixed"),  # standard and URL-safe
)
CANDIDATE = r"[A-Za-z0-9+/_-]{20,}"
ALLOW = (r"(?i)example|sample|dummy|placeholder|xxxx", r"(.)\1{7,}")


def _either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


ASSIGN = f"({'|'.join(map(_either_case, KEYWORDS))}){ASSIGN_TAIL}"


def _spans(text: Column, hits: Column, pattern: str) -> Column:
    """array<struct(start, end, hit)>: gaps between hits and the hits themselves, laid end to end."""
    gaps = F.split(text, pattern, -1)
    zipped = F.arrays_zip(F.slice(gaps, 1, F.size(hits)).alias("gap"), hits.alias("hit"))
    none = F.array().cast("array<struct<start:int,end:int,hit:string>>")

    def step(acc, x):
        start = acc["pos"] + F.length(x["gap"])
        end = start + F.length(x["hit"])
        one = F.struct(start.alias("start"), end.alias("end"), x["hit"].alias("hit"))
        return F.struct(end.alias("pos"), F.concat(acc["out"], F.array(one)).alias("out"))

    start = F.struct(F.lit(0).alias("pos"), none.alias("out"))
    return F.when(F.size(hits) > 0, F.aggregate(zipped, start, step, lambda acc: acc["out"])).otherwise(none)


def window_entropy(candidate: Column, alphabet: str, window: int) -> Column:
    """The largest entropy of any `window` neighbouring characters of the alphabet; 0 if there is no such window.

    With n(c) the count of c in the window, the entropy is log2(w) - sum n(c) log2 n(c) / w, so one step
    changes two terms of the sum.
    """
    ids = F.transform(F.split(candidate, ""), lambda ch: F.when(ch == "", 0).otherwise(F.instr(F.lit(alphabet), ch)))
    zeros = F.array_repeat(F.lit(0), len(alphabet))

    def nlogn(n):
        return F.when(n > 0, n * F.log2(n)).otherwise(F.lit(0.0))

    pairs = F.arrays_zip(
        ids.alias("come"), F.concat(F.array_repeat(F.lit(0), window), ids).alias("gone")
    )

    def step(acc, x):
        inside = x["come"] > 0
        full = acc["run"] >= window
        gone = F.when(full, x["gone"]).otherwise(0)
        counts = F.when(
            inside,
            F.transform(
                acc["counts"],
                lambda n, k: n + (k + 1 == x["come"]).cast("int") - (k + 1 == gone).cast("int"),
            ),
        ).otherwise(zeros)
        plus = F.element_at(acc["counts"], F.greatest(x["come"], F.lit(1)))
        minus = F.element_at(acc["counts"], F.greatest(gone, F.lit(1)))
        change = nlogn(plus + 1) - nlogn(plus) - F.when(gone > 0, nlogn(minus) - nlogn(minus - 1)).otherwise(0.0)
        total = F.when(inside, acc["total"] + F.when(gone == x["come"], 0.0).otherwise(change)).otherwise(0.0)
        run = F.when(inside, acc["run"] + 1).otherwise(0)
        best = F.when(run >= window, F.greatest(acc["best"], math.log2(window) - total / window)).otherwise(acc["best"])
        return F.struct(counts.alias("counts"), run.alias("run"), total.alias("total"), best.alias("best"))

    start = F.struct(zeros.alias("counts"), F.lit(0).alias("run"), F.lit(0.0).alias("total"), F.lit(0.0).alias("best"))
    whole = F.filter(pairs, lambda x: x["come"].isNotNull())
    return F.aggregate(whole, start, step, lambda acc: acc["best"])


def scan_secrets(
    docs: DataFrame,
    text_col: str = "text",
    classes=CLASSES,
    candidate: str = CANDIDATE,
    allow=ALLOW,
    out_col: str = "secret_spans",
) -> DataFrame:
    """Add `out_col`, array<struct<kind, start, end, hit>> ordered by start, then kind; other columns stay."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    names = {k: f"__{k}" for k in KINDS}
    patterns = {"assign": ASSIGN, "access": ACCESS, "hex": HEX}
    out = docs.withColumns({names[k]: F.regexp_extract_all(text, F.lit(p), F.lit(0)) for k, p in patterns.items()})
    out = out.withColumns({names[k]: _spans(text, F.col(names[k]), p) for k, p in patterns.items()})

    def sure(x):
        keep = x["hit"].rlike("[0-9]") & x["hit"].rlike("[A-Za-z]")
        for pattern in allow:
            keep = keep & ~x["hit"].rlike(pattern)
        loud = F.lit(False)
        for _, alphabet, window, threshold, *how in classes:
            passes = window_entropy(F.lower(x["hit"]) if "fold" in how else x["hit"], alphabet, window) >= threshold
            if "mixed" in how:
                passes = x["hit"].rlike("[a-z]") & x["hit"].rlike("[A-Z]") & passes
            loud = loud | passes
        return F.when(keep, loud).otherwise(False)

    def tagged(kind, rank, spans):
        return F.transform(
            spans,
            lambda x: F.struct(
                x["start"].alias("start"), F.lit(rank).alias("rank"), x["end"].alias("end"),
                F.lit(kind).alias("kind"), x["hit"].alias("hit"),
            ),
        )

    out = out.withColumn(
        names["assign"],
        F.filter(F.col(names["assign"]), lambda x: F.length(F.regexp_extract(x["hit"], ASSIGN, 2)) >= MIN_ASSIGNED),
    )
    base = F.concat(*(tagged(k, i, F.col(names[k])) for i, k in enumerate(KINDS[:3])))
    out = out.withColumn("__base", F.array_sort(base))
    # Candidates are looked for in what the base kinds leave, so that a token beside a base span is not lost with it.
    blank = F.aggregate(
        "__base", text, lambda acc, b: F.overlay(acc, F.repeat(F.lit(" "), b["end"] - b["start"]), b["start"] + 1, b["end"] - b["start"])
    )
    out = out.withColumn("__rest", F.when(F.size("__base") > 0, blank).otherwise(text))
    out = out.withColumn(names["entropy"], F.regexp_extract_all("__rest", F.lit(candidate), F.lit(0)))
    out = out.withColumn(names["entropy"], _spans(F.col("__rest"), F.col(names["entropy"]), candidate))
    out = out.withColumn(names["entropy"], F.filter(F.col(names["entropy"]), sure))
    everything = F.array_sort(F.concat(F.col("__base"), tagged("entropy", 3, F.col(names["entropy"]))))
    result = F.transform(everything, lambda x: F.struct(x["kind"], x["start"], x["end"], x["hit"]))
    return out.withColumn(out_col, result).drop(*names.values(), "__base", "__rest")


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    spans = F.col("secret_spans")

    def count(kind):
        return F.size(F.filter(spans, lambda x: x["kind"] == kind)).cast("long")

    def joined(xs):
        return F.array_join(
            F.transform(xs, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ","
        )

    return scan_secrets(docs).select(
        "doc_id",
        count("assign").alias("n_assign"),
        count("access").alias("n_access"),
        count("hex").alias("n_hex"),
        F.sha2(joined(F.filter(spans, lambda x: x["kind"] != "entropy")).cast("binary"), 256).alias("base_sha256"),
        joined(spans).alias("spans"),
    )
