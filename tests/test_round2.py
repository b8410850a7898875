"""Whole jobs at size: relations computed once, counts without results, streams into files."""

from ajx.operators.reduce import full_reduce, reduced
from ajx.plans.hypergraph import join_query


def test_reduction_reads_each_input_once(spark):
    q = join_query("A(x,y), B(y,z), C(z,w), D(w,v)")
    read = spark.sparkContext.accumulator(0)

    def seen(batches):
        for b in batches:
            read.add(len(b))
            yield b

    raw = {r.name: spark.createDataFrame([(i, (i * 3 + k) % 7) for i in range(10)], ", ".join(f"{a} long" for a in sorted(r.attrs))) for k, r in enumerate(q.rels)}
    counted = {n: df.mapInPandas(seen, df.schema) for n, df in raw.items()}
    got = reduced(q, counted)
    want = full_reduce(q, raw)
    assert read.value == 40
    for n in q.names:
        assert sorted(map(tuple, got[n].collect())) == sorted(map(tuple, want[n].select(*got[n].columns).collect())), n


def test_nested_loop_of_three_has_two_names(spark):
    import __spark_entry__

    out = __spark_entry__.queries()["base_nested_loop_k"](spark, "/root/testdata/sf0.001")
    assert out.columns == ["n", "n_1"]
    nations = {r["n_nationkey"]: r["n_regionkey"] for r in spark.read.parquet("/root/testdata/sf0.001/nation.parquet").collect()}
    c = [r["c_nationkey"] for r in spark.read.parquet("/root/testdata/sf0.001/customer.parquet").collect()]
    t = [nations[r["s_nationkey"]] for r in spark.read.parquet("/root/testdata/sf0.001/supplier.parquet").collect()]
    want = {n: c.count(n) * t.count(r) for n, r in nations.items() if n in c and r in t}
    assert {r["n"]: r["n_1"] for r in out.collect()} == want


def test_distinct_of_a_plan(spark):
    from ajx.operators.emit import EmitConf, acyclic_join

    q = join_query("A(x,y), B(y,z), C(z,w)")
    rels = {r.name: spark.createDataFrame([(i % 5, (i * 3 + k) % 4) for i in range(12)], ", ".join(f"{a} long" for a in sorted(r.attrs))) for k, r in enumerate(q.rels)}
    plan = acyclic_join(q, rels, EmitConf(4, 2))
    for attrs in (["x"], ["x", "z"], ["w", "x"], ["y"]):
        assert sorted(map(tuple, plan.distinct(attrs).collect())) == sorted(set(map(tuple, plan.df().select(*attrs).collect()))), attrs


def test_results_of_stored_chain_are_not_written(spark, monkeypatch):
    from ajx.operators import baselines

    written = []
    monkeypatch.setattr(baselines, "_stored", lambda df: written.append(sorted(df.columns)) or df)
    q = join_query("A(x,y), B(y,z), C(z,w)")
    rels = {r.name: spark.createDataFrame([(1, 1)], ", ".join(f"{a} long" for a in sorted(r.attrs))) for r in q.rels}
    assert baselines.pairwise(q, rels).count() == 1
    assert written == [["x", "y", "z"]]


def test_appended_stream_rows_are_files(spark):
    from pyspark.sql import functions as F

    from ajx.streaming import streams

    stream = streams.events_stream(spark, "/root/testdata/sf0.001")
    out = streams.drain(stream.select("event_id"))
    assert out.inputFiles() and out.count() == spark.read.parquet("/root/testdata/sf0.001/events.parquet").count()
    none = streams.drain(stream.filter(F.lit(False)).select("event_id"))
    assert none.columns == ["event_id"] and none.count() == 0


def test_counting_peel_equals_counted_results(spark):
    import random

    from pyspark.sql import functions as F

    from ajx.operators.peel import EmitConf, peel_count, peel_join

    rng = random.Random(7)
    shapes = {
        "A(x,y), B(y,z), C(z,w)": (["x"], ["x", "w"]), "K(a,b,c), P(a,p), Q(b,q), R(c,r)": (["p"],), "I(u), A(x,y), B(y,z)": (["y"],),
    }
    for text, groups in shapes.items():
        q = join_query(text)
        rels = {}
        for r in q.rels:
            rows = {tuple(rng.choice([0, 0, 1, 2, 3]) if a in "abcyz" else rng.randrange(6) for a in sorted(r.attrs)) for _ in range(14)}
            rels[r.name] = spark.createDataFrame(sorted(rows), ", ".join(f"{a} int" for a in sorted(r.attrs)))
        rels = reduced(q, rels)
        whole = peel_join(q, rels, EmitConf(100, 1), "first", assume_reduced=True).cache()
        truth = {tuple(by): sorted(map(tuple, whole.groupBy(*by).agg(F.count("*").alias("n")).collect())) for by in groups}
        for mem in (1, 4):
            for by in groups:
                got = peel_count(q, rels, by, EmitConf(mem, 1), "smallest", assume_reduced=True)
                assert truth[tuple(by)] and sorted(map(tuple, got.collect())) == truth[tuple(by)], (text, mem, by)
