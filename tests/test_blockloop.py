"""Nested loops look at every pair, in as many tasks as the pairs ask for."""

import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from ajx.operators import blockloop
from ajx.operators.baselines import nested_loop, nested_loop_k
from ajx.operators.blockloop import grid


def test_pairs_not_bytes_make_the_tasks(spark):
    r1 = spark.range(20_000).select(F.pmod(F.col("id"), F.lit(7)).cast("int").alias("n"), F.col("id").alias("c")).distinct()
    r2 = spark.range(20_000).select((F.col("id") * 3).alias("c"), F.col("id").alias("o")).distinct()
    out = nested_loop(r1, r2)
    assert out.columns == ["n", "c", "o"]
    per_task = out.groupBy(F.spark_partition_id().alias("p")).count().collect()
    assert len(per_task) >= 4 and sum(r["count"] for r in per_task) == 6667
    assert out.filter("c <> 3 * o OR n <> c % 7").count() == 0


@pytest.mark.parametrize("small", [False, True])
def test_loops_equal_brute_force(spark, monkeypatch, small):
    if small:  # many parts, strips and batches
        for name, n in {"MOST_PAIRS": 300, "FEW_PAIRS": 50, "HELD_ROWS": 11, "STRIP": 40, "SPARSE": 3, "OUT_ROWS": 5}.items():
            monkeypatch.setattr(blockloop, name, n)
    rng = random.Random(5)
    values = [None, 0, 1, -1, 2**32, 2**32 + 1, -(2**32), 2**63 - 1, -(2**63), 7, 7, 7]
    a = [(rng.choice(values), rng.choice(["u", "v", None])) for _ in range(60)]
    b = [(rng.choice(values), rng.choice([0.5, None])) for _ in range(40)]
    r1, r2 = spark.createDataFrame(a, "c long, x string"), spark.createDataFrame(b, "c long, y double")
    want = Counter((c, x, y) for c, x in a for d, y in b if c is not None and c == d)
    out = nested_loop(r1, r2)
    assert out.columns == ["c", "x", "y"] and Counter(map(tuple, out.collect())) == want


@pytest.mark.parametrize("strip, sparse, out_rows", [(1, 1, 1), (40, 3, 5), (64, 100, 7), (640_000, 100, 100_000)])
def test_strips_find_every_equal_pair(monkeypatch, strip, sparse, out_rows):
    for name, n in {"STRIP": strip, "SPARSE": sparse, "OUT_ROWS": out_rows}.items():
        monkeypatch.setattr(blockloop, name, n)
    rng = random.Random(3)
    draws = [lambda: rng.randrange(3), lambda: rng.randrange(-400, 400), lambda: rng.randrange(2) << 62, lambda: rng.choice([2**63 - 1, -(2**63), 65536 * rng.randrange(9)])]
    for draw in draws:
        outer, inner = (np.array([draw() for _ in range(n)], np.int64) for n in (157, 23))
        short = blockloop._short
        monkeypatch.setattr(blockloop, "_short", (lambda v: short(v) & np.uint16(3)) if strip == 64 else short)  # digests that often agree
        found = [(int(i), int(j)) for x, y in blockloop._hits(outer, inner) for i, j in zip(x, y, strict=True)]
        monkeypatch.setattr(blockloop, "_short", short)
        assert Counter(found) == Counter((i, j) for i in range(157) for j in range(23) if outer[i] == inner[j])


def test_batches_may_hold_several_blocks():
    a = [(2 * t, v, 10 * t + v) for t in range(3) for v in range(4)]
    b = [(2 * t + 1, v, -v) for t in (0, 2, 3) for v in (1, 3, 3, 9)]
    rows = sorted(a + b)
    cols = dict(zip(("_k", "_v", "x"), map(list, zip(*rows)), strict=True))
    whole = pa.record_batch({"_k": pa.array(cols["_k"], pa.int64()), "_v": pa.array(cols["_v"], pa.int64()), "x": cols["x"], "y": cols["x"]})
    want = Counter((x, y) for k, v, x in a for k2, v2, y in b if k2 == k + 1 and v == v2)
    for n in (1, 3, 5, 100):
        batches = [whole.slice(lo, n) for lo in range(0, whole.num_rows, n)]
        out = [r for got in blockloop._block_loop(["x"], ["y"])(iter(batches)) for r in zip(*(c.to_pylist() for c in got.columns), strict=True)]
        assert Counter(out) == want, n


def test_loops_on_two_columns_of_unlike_width(spark):
    a = [(i % 5 if i % 7 else None, i % 3, i) for i in range(50)]
    b = [(i % 6, i % 4 if i % 5 else None, -i) for i in range(40)]
    r1, r2 = spark.createDataFrame(a, "p int, q long, x long"), spark.createDataFrame(b, "p long, q int, y int")
    want = Counter((p, q, x, y) for p, q, x in a for p2, q2, y in b if None not in (p, q, p2, q2) and (p, q) == (p2, q2))
    out = nested_loop(r1, r2)
    assert out.dtypes == [("p", "int"), ("q", "bigint"), ("x", "bigint"), ("y", "int")] and Counter(map(tuple, out.collect())) == want
    keys = nested_loop(r1.select("p"), r2.select("p"))
    assert keys.columns == ["p"] and keys.count() == sum(p == p2 for p, _, _ in a for p2, _, _ in b if p is not None)


def test_loops_of_other_values_none_and_chains(spark):
    s1, s2 = spark.createDataFrame([("a", 1), ("b", 2), (None, 3)], "k string, x int"), spark.createDataFrame([("a", 4), (None, 5)], "k string, y int")
    assert [tuple(r) for r in nested_loop(s1, s2).collect()] == [("a", 1, 4)]
    n1, n2 = spark.createDataFrame([(1, 2)], "a int, b int"), spark.createDataFrame([], "b int, c int")
    assert nested_loop(n1, n2).count() == 0 and nested_loop(n2, n1).count() == 0
    n3, n4 = spark.createDataFrame([(2, 3), (2, 4)], "b int, c int"), spark.createDataFrame([(3, 9), (4, 9), (4, 8)], "c int, d int")
    assert sorted(map(tuple, nested_loop_k([n1, n3, n4]).select("a", "b", "c", "d").collect())) == [(1, 2, 3, 9), (1, 2, 4, 8), (1, 2, 4, 9)]


def test_grid_covers_all_pairs_with_bounded_tasks():
    for n1, n2 in [(0, 5), (5, 0), (1, 1), (900_000, 9_000_000), (9_000_000, 900_000), (25, 10**9), (10**9, 25), (10**9, 1)]:
        a, b = grid(n1, n2)
        assert a >= 1 and b >= 1 and n1 / a <= blockloop.HELD_ROWS and n1 * n2 / (a * b) <= 2 * blockloop.MOST_PAIRS, (n1, n2, a, b)
    assert grid(900_000, 9_000_000) == (3, 22)
