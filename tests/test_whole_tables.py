"""Queries over whole tables."""

import random
from collections import Counter
from functools import reduce

from pyspark.sql import functions as F

import __spark_entry__
from ajx.operators import special
from ajx.operators.peel import EmitConf
from ajx.sources.workloads import workload

SF = "/root/testdata/sf0.001"


def test_whole_queries_against_tables(spark):
    queries = __spark_entry__.queries()
    c = [(r[0], r[1]) for r in spark.read.parquet(f"{SF}/customer.parquet").select("c_custkey", "c_nationkey").collect()]
    s = [r[0] for r in spark.read.parquet(f"{SF}/supplier.parquet").select("s_nationkey").collect()]
    e = Counter(r[0] for r in spark.read.parquet(f"{SF}/events.parquet").select("user_id").collect())
    x, y = Counter(n for _, n in c), Counter(s)
    expected = {
        "union_all": x + y, "union_distinct": Counter({*x, *y}), "intersect": Counter({*x} & {*y}), "intersect_all": x & y,
        "except": Counter({*x} - {*y}), "except_all": x - y,
    }
    for key, want in expected.items():
        assert Counter(r[0] for r in queries[f"set_{key}"](spark, SF).collect()) == want, key
    ids = {k for k, _ in c}
    inner, lone, other = sum(e[k] for k in ids), sum(not e[k] for k in ids), sum(v for k, v in e.items() if k not in ids)
    got = {k: queries[f"join_{k}"](spark, SF).count() for k in ("left", "right", "full")}
    assert got == {"left": inner + lone, "right": inner + other, "full": inner + lone + other}
    assert {"peel_star_m2m", "line8_reduce", "base_nested_loop_k"} <= set(queries)


def test_star_on_a_small_instance(spark):
    q, rng = workload("star_m2m").q, random.Random(4)
    rels = {}
    for name in q.names:
        cols = sorted(q[name].attrs)
        rows = {tuple(rng.randrange(4) for _ in cols) for _ in range(9)}
        rels[name] = spark.createDataFrame(sorted(rows), ", ".join(f"{a} int" for a in cols))
    out = special.star_join(q, rels, EmitConf(8, 4))
    rows = [[r.asDict() for r in rels[n].collect()] for n in q.names]
    brute = reduce(lambda a, b: [x | y for x in a for y in b if all(x[k] == y[k] for k in x.keys() & y.keys())], rows)
    assert brute
    assert {r["z"]: r["n"] for r in out.groupBy("z").agg(F.count("*").alias("n")).collect()} == Counter(x["z"] for x in brute)
