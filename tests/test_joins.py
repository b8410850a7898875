"""Join methods against brute force, over memory sizes, orders and edge cases."""

import itertools
import os
import random
from datetime import datetime

import pytest

from ajx.operators import baselines, ledger, measures, special
from ajx.operators.chunks import CHUNK, chunk_heavy, chunk_light, chunk_plain, split_heavy_light
from ajx.operators.emit import acyclic_join
from ajx.operators.line3 import line3
from ajx.operators.pairjoin import hybrid_pair, nested_loop_pair
from ajx.operators.peel import EmitConf, peel_join
from ajx.operators.reduce import full_reduce
from ajx.plans import families
from ajx.plans.hypergraph import JoinQuery, NotAcyclic, join_query, line, lollipop, star, triangle
from ajx.plans.sqlfront import acyclic_sql
from ajx.queries import QUERIES
from ajx.sources import instances
from ajx.streaming import streams


def tables(spark, q: JoinQuery, n: int, dom: int, seed: int):
    rng = random.Random(seed)
    rows, frames = {}, {}
    for r in q.rels:
        cols = sorted(r.attrs)
        rows[r.name] = {tuple(0 if rng.random() < 0.5 else rng.randrange(dom) for _ in cols) for _ in range(n)}
        frames[r.name] = spark.createDataFrame(sorted(rows[r.name]), ", ".join(f"{c} int" for c in cols))
    return rows, frames


def brute(q: JoinQuery, rows) -> list[tuple]:
    found = [{}]
    for r in q.rels:
        cols = sorted(r.attrs)
        found = [{**f, **dict(zip(cols, t))} for f in found for t in rows[r.name] if all(f.get(c, x) == x for c, x in zip(cols, t))]
    return sorted(tuple(f[a] for a in sorted(q.attrs)) for f in found)


def got(df, q):
    return sorted(map(tuple, df.select(*sorted(q.attrs)).collect()))


@pytest.mark.parametrize("q", [line(4), star(3), join_query("A(c,e), B(c,o), C(c,n)"), join_query("A(x), B(y,z), C(z)")], ids=["line4", "star3", "shared", "island_bud"])
def test_peeling_equals_brute_force(spark, q):
    rows, frames = tables(spark, q, 12, 5, 1)
    expected = brute(q, rows)
    for strategy, mem in (("first", 3), ("last", 100), ("best", 4)):
        assert got(peel_join(q, frames, EmitConf(mem, 2), strategy), q) == expected
    assert measures.join_size(q, frames).first()["n"] == len(expected)
    assert got(baselines.without_split(q, frames, EmitConf(3, 2)), q) == expected


def test_small_lines(spark):
    q = line(2)
    rows, f = tables(spark, q, 25, 5, 2)
    for fn in (nested_loop_pair, hybrid_pair):
        assert got(fn(f["R1"], f["R2"], "v2", 4), q) == brute(q, rows)
    q = line(3)
    rows, f = tables(spark, q, 20, 5, 3)
    for mem, buckets in ((4, 1), (4, 3), (1000, 1)):
        assert got(line3(f["R1"], f["R2"], f["R3"], mem, buckets), q) == brute(q, rows)


def test_pivot_line(spark):
    q, rels = instances.unbalanced5(spark, 8, 3, 2, 4, 8)
    n = measures.join_size(q, rels).first()["n"]
    reduced = full_reduce(q, rels)
    out = special.line5_pivot([reduced[x] for x in q.names], EmitConf(4, 2))
    assert out.count() == out.distinct().count() == n


def test_nulls_empty_dangling(spark):
    q = line(3)
    r1 = spark.createDataFrame([(1, 1), (None, 1), (2, None)], "v1 int, v2 int")
    r2 = spark.createDataFrame([(1, 7), (9, 9)], "v2 int, v3 int")
    r3 = spark.createDataFrame([(7, None), (7, 5)], "v3 int, v4 int")
    rels = {"R1": r1, "R2": r2, "R3": r3}
    expected = {(1, 1, 7, None), (1, 1, 7, 5), (None, 1, 7, None), (None, 1, 7, 5)}
    assert {tuple(r) for r in acyclic_join(q, rels, EmitConf(2, 1)).df().select("v1", "v2", "v3", "v4").collect()} == expected
    assert full_reduce(q, rels)["R2"].collect() == [(1, 7)]
    assert peel_join(q, {**rels, "R2": r2.limit(0)}, EmitConf(2, 1)).count() == 0
    with pytest.raises(NotAcyclic):
        peel_join(triangle(), {})


def test_chunk_laws(spark):
    mem = 8
    df = instances.skewed(spark, mem, 12)
    hot, cold = split_heavy_light(df, "v", mem)
    sizes = {r["v"]: r["count"] for r in df.groupBy("v").count().collect()}
    assert {r["v"] for r in hot.collect()} == {v for v, n in sizes.items() if n >= mem}
    heavy = [r["count"] for r in chunk_heavy(hot, "v", mem).groupBy("v", CHUNK).count().collect()]
    assert max(heavy) <= mem and sum(heavy) == hot.count() and len(heavy) == sum(-(-n // mem) for n in sizes.values() if n >= mem)
    for buckets in (1, 3):
        light = chunk_light(df, "v", mem, buckets=buckets)
        per = light.groupBy(CHUNK).count().collect()
        assert light.count() == cold.count() and max(r["count"] for r in per) < 2 * mem
        assert light.groupBy("v").agg({CHUNK: "min"}).count() == light.select("v", CHUNK).distinct().count()
    plain = [r["count"] for r in chunk_plain(df, mem).groupBy(CHUNK).count().collect()]
    assert max(plain) <= mem and len(plain) == -(-df.count() // mem)


def test_measures_on_worst_cases(spark):
    q, rels = instances.balanced5(spark)
    for s in ({"R1", "R3", "R5"}, {"R1", "R4"}, {"R2", "R5"}):
        sub = measures.subjoin_size(q, rels, s).first()["n"]
        assert sub == measures.partial_size(q, rels, s).first()["n"] == measures.partial_join(q, rels, s).count()
    q, rels = instances.pair(spark, 32, 16)
    row = measures.instance_bounds(q, rels, 8, 4).first()
    assert row["gap"] == 1.0 and row["lower"] == 32 * 16 / 32


def test_ledger_orders_methods(spark):
    q, rels = instances.pair(spark, 64, 64)
    pair = ledger.io_pair_hybrid(rels["R1"], rels["R2"], "v2", 8, 4).first()["io"]
    loops = ledger.io_nested_loop(rels["R1"], rels["R2"], 8, 4).first()["io"]
    assert loops <= pair <= 2 * loops  # one value: nothing to gain, sorting to lose
    fan = {"R1": instances.cross(spark, v1=2, v2=32), "R2": instances.cross(spark, v2=32, v3=2)}
    assert ledger.io_pair_hybrid(fan["R1"], fan["R2"], "v2", 8, 4).first()["io"] < ledger.io_nested_loop(fan["R1"], fan["R2"], 8, 4).first()["io"]
    q, rels = instances.line3_fans(spark, 64, 64)
    ours = ledger.io_line3(rels["R1"], rels["R2"], rels["R3"], "v2", "v3", 8, 4).first()["io"]
    assert ours <= 3 * (64 * 64 / 32 + 2 * 64 / 4)
    assert ledger.round_robin_cost([5, 3, 9]) == 9 and ledger.io_pairwise([4, 4], [16], 4) == 6


def test_plan_has_no_cartesian_product(spark):
    q = line(4)
    _, f = tables(spark, q, 12, 5, 5)
    plan = peel_join(q, f, EmitConf(4, 2), ["R1", "R4"])._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_rule_front_and_lollipop(spark):
    q = lollipop(2)
    rows, f = tables(spark, q, 10, 4, 6)
    assert got(special.lollipop_join(q, f, EmitConf(3, 2)), q) == brute(q, rows)
    spark.createDataFrame([(1, 2), (3, 2)], "a int, b int").createOrReplaceTempView("ta")
    spark.createDataFrame([(2, 5), (2, 6)], "b int, c int").createOrReplaceTempView("tb")
    assert acyclic_sql(spark, "ta(x, y), tb(y, z) -> count").first()["n"] == len(list(itertools.product((1, 3), (5, 6))))
    assert acyclic_sql(spark, "ta(x, y), tb(y, z) -> exists").first()["found"]


def test_pair_without_common_heavy_values_is_linear(spark):
    mem, block = 8, 4
    r1 = instances.cross(spark, v1=40, v2=3).unionByName(spark.range(50).selectExpr("id AS v1", "id + 10 AS v2"))
    r2 = spark.range(50).selectExpr("id AS v2", "id AS v3").unionByName(instances.cross(spark, v2=1, v3=60).selectExpr("v2 + 20 AS v2", "v3"))
    a, b = r1.count(), r2.count()
    assert ledger.io_pair_hybrid(r1, r2, "v2", mem, block).first()["io"] <= 2 * (-(-a // block) - (-b // block)) + 2
    assert ledger.moved_pair(r1, r2, "v2", mem).first()["moved"] == a + b
    hot = instances.pair(spark, 20, 10)[1]
    assert ledger.moved_pair(hot["R1"], hot["R2"], "v2", mem).first()["moved"] == 20 + 3 * 10


def test_certifying_instances_reach_the_largest_subjoin(spark):
    made = instances.of_domains
    q = line(4, [16, 4, 8, 16])
    for s, z in families.certify(q).items():
        if z:
            assert measures.partial_size(q, made(spark, q, z), s).first()["n"] == round(families.worst_case_size(q, s))
    sf = "/root/testdata/sf0.001"  # NC, nations with their regions twice, SM: every nation has customers or suppliers in its region
    n = [spark.read.parquet(f"{sf}/{t}.parquet").count() for t in ("customer", "supplier")]
    got = {r["subset"]: r["n"] for r in QUERIES["certify_l4"](spark, sf).collect()}
    assert (got["1"], got["4"], got["1,4"]) == (n[0], n[1], n[0] * n[1]) and len(got) >= 8


def test_late_rows_are_dropped(spark, tmp_path):
    # a row is late when the batch before it has let the watermark pass its window
    batches = [[datetime(2024, 1, 1, 5), datetime(2024, 1, 3, 12)], [datetime(2024, 1, 3, 1)], [datetime(2024, 1, 1, 6)], [datetime(2024, 1, 6)]]
    (tmp_path / "in").mkdir()
    for k, rows in enumerate(batches):
        spark.createDataFrame([(t,) for t in rows], "ts timestamp").coalesce(1).write.parquet(str(tmp_path / f"b{k}"))
        target = tmp_path / "in" / f"{k}.parquet"
        next((tmp_path / f"b{k}").glob("*.parquet")).rename(target)
        os.utime(target, (10**9 + 60 * k, 10**9 + 60 * k))
    stream = spark.readStream.schema("ts timestamp").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = sorted((r["start"].day, r["n"]) for r in streams.drain(streams.without_late(stream)).collect())
    assert got == [(1, 1), (3, 2)]
