"""Bitmaps of line dedup: never above the number of differing words, and of use between a wide and a narrow one."""

import random

from pyspark.sql import functions as F

from ajx.llm import line_dedup


def test_bitmaps_bound_the_differing_words(spark):
    rng = random.Random(5)
    lines = []
    for k, n in enumerate((1, 2, 57, 58, 59, 116, 117, 130, 200)):
        words = [f"w{k}_{i}" for i in range(n)]
        lines += [" ".join(words), "  ".join([*words[n // 9 + 1 :], *(f"v{k}_{i}" for i in range(n // 9))]) + " ", "\t".join(rng.sample(words, n))]
    docs = spark.createDataFrame([(0, 0, "\n".join(lines))], "id long, copy long, text string")
    hashed = line_dedup.hashed_lines(docs).cache()
    sets = line_dedup.line_sets(hashed, line_dedup.word_ranks(hashed), 80).join(hashed, ["id", "at"]).cache()
    x, y = sets.alias("x"), sets.alias("y")
    common = F.size(F.array_intersect("x.hs", "y.hs"))
    pairs = x.crossJoin(y).select(F.col("x.n").alias("n"), F.col("y.n").alias("m"), line_dedup._distance().alias("bits"), (F.col("x.n") + F.col("y.n") - 2 * common).alias("words")).collect()
    want = [len(set(line.split())) for line in lines]
    assert sorted(r["n"] for r in sets.select("n").collect()) == sorted(n for n in want if n)
    assert all(r["bits"] <= r["words"] for r in pairs)
    assert all(r["bits"] > 0 for r in pairs if r["n"] == 58 and r["m"] >= 117)
