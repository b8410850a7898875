"""The last join of the stored pairwise plan is dealt out by its results and made in blocks."""

from collections import Counter
from itertools import groupby

import pytest
from pyspark.sql import functions as F

from ajx.operators.baselines import pairwise
from ajx.operators.chunks import meet_blocks
from ajx.plans.hypergraph import join_query
from ajx.sources import store


def test_results_of_one_value_make_many_tasks_and_repeat_in_blocks(spark):
    q = join_query("A(x,y), B(y,z), C(z,w)")
    rels = {
        "A": spark.createDataFrame([(i, 7) for i in range(900)], "x long, y int"),
        "B": spark.createDataFrame([(7, 1), (8, 1)], "y int, z long"),
        "C": spark.createDataFrame([(1, i) for i in range(5000)], "z long, w long"),
    }
    out = pairwise(q, rels, results_per_task=300_000)
    assert out.columns == ["z", "y", "x", "w"]
    sums = out.agg(F.count("*"), F.sum("x"), F.sum("w"), F.countDistinct("x", "w")).first()
    assert tuple(sums) == (4_500_000, 5000 * sum(range(900)), 900 * sum(range(5000)), 4_500_000)
    per_task = [r["count"] for r in out.groupBy(F.spark_partition_id().alias("p")).count().collect()]
    assert len(per_task) >= 6 and max(per_task) <= 1_500_000
    rows = out.withColumn("p", F.spark_partition_id()).filter("x < 20").select("p", "x", "w").collect()
    runs = Counter(tuple(r["w"] for r in g) for _, g in groupby(rows, key=lambda r: (r["p"], r["x"])))
    assert sum(len(r) * n for r, n in runs.items()) == 100_000 and len(runs) <= 30  # few runs of inner rows, each for many outer ones


@pytest.mark.parametrize("per_task, block", [(1, 1), (7, 3), (30, 2), (10**6, 2)])
def test_blocks_equal_brute_force(spark, per_task, block):
    a = [(i % 3 if i % 5 else None, i % 2, "s" if i % 4 else None) for i in range(40)] + [(0, 0, "s")] * 3
    b = [(i % 4, i % 2 if i % 7 else None, i % 3) for i in range(30)]
    r1, r2 = spark.createDataFrame(a, "p int, q long, x string"), spark.createDataFrame(b, "p int, q long, y int")
    want = Counter((p, q, x, y) for p, q, x in a for p2, q2, y in b if None not in (p, q) and (p, q) == (p2, q2))
    out = meet_blocks(r1, r2, ["p", "q"], per_task, block)
    assert out.columns == ["p", "q", "x", "y"] and Counter(map(tuple, out.collect())) == want
    assert meet_blocks(r1, r2.filter("false"), ["p", "q"], per_task, block).count() == 0


def test_written_results_are_small(spark, tmp_path):
    r1 = spark.range(300).select((F.col("id") % 5).alias("v"), F.col("id").alias("c"))
    r2 = spark.range(100_003).select((F.col("id") % 5).alias("v"), F.xxhash64("id").alias("s"))
    out = meet_blocks(r1, r2, ["v"], 2_000_000)
    out.write.parquet(str(tmp_path / "out"))
    n = out.count()
    assert n == 60 * 100_003
    assert sum(f.stat().st_size for f in (tmp_path / "out").iterdir()) < 0.7 * n  # eight bytes each, some 1.6 without blocks


def test_stored_intermediates_go_when_the_next_is_there(spark):
    q = join_query("A(x,y), B(y,z), C(z,w), D(w,v)")
    rels = {r.name: spark.createDataFrame([(i, i) for i in range(4)], ", ".join(f"{a} long" for a in sorted(r.attrs))) for r in q.rels}
    before = len(store._KEPT)
    assert pairwise(q, rels).count() == 4
    assert len(store._KEPT) == before + 1
