"""The outermost join of a peel is dealt out by the number of results, not by the bytes of its inputs."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

from ajx.operators.baselines import without_split, worst_branch
from ajx.operators.peel import EmitConf
from ajx.plans.hypergraph import join_query

METHODS = [without_split, worst_branch]


@pytest.mark.parametrize("method", METHODS)
def test_many_results_of_one_value_make_many_tasks(spark, method):
    q = join_query("A(x,y), B(y,z), C(z,w)")
    a = [(i, 7) for i in range(300)] + [(i, 8) for i in range(5)] + [(1, None), (2, 99)]
    b = [(7, 1), (7, 2), (8, 1), (None, 1), (6, 1)]
    c = [(1, i) for i in range(150)] + [(2, i) for i in range(40)] + [(None, 3)]
    rels = {"A": spark.createDataFrame(a, "x long, y int"), "B": spark.createDataFrame(b, "y int, z long"), "C": spark.createDataFrame(c, "z long, w long")}
    want = Counter((w, x, y, z) for x, y in a for y2, z in b if y is not None and y == y2 for z2, w in c if z == z2)
    out = method(q, rels, EmitConf(8, 4), results_per_task=1000)
    assert Counter(map(tuple, out.select("w", "x", "y", "z").collect())) == want
    per_task = out.groupBy(F.spark_partition_id().alias("p")).count().collect()
    assert max(r["count"] for r in per_task) < len(list(want.elements())) / 4


@pytest.mark.parametrize("method", METHODS)
def test_few_results_and_none(spark, method):
    q = join_query("A(x,y), B(y,z), C(z,w)")
    frame = lambda rows, names: spark.createDataFrame(rows, names)
    rels = {"A": frame([(1, 2)], "x long, y long"), "B": frame([(2, 3)], "y long, z long"), "C": frame([(3, 4)], "z long, w long")}
    assert [tuple(r) for r in method(q, rels, EmitConf(8, 4)).select("w", "x", "y", "z").collect()] == [(4, 1, 2, 3)]
    rels["C"] = frame([], "z long, w long")
    assert method(q, rels, EmitConf(8, 4)).count() == 0
