"""What line dedup stores and sorts: no set before equal ones are one row, keys as plain longs, sieves without gaps."""

from pyspark.sql import functions as F

from ajx.llm import line_dedup


def test_sets_are_stored_once_and_keys_never_null(spark, monkeypatch):
    stored, whole = [], line_dedup.stash

    def note(df, **options):
        stored.append((df.columns, options))
        return whole(df, **options)

    monkeypatch.setattr(line_dedup, "stash", note)
    text = "a b c d e\na  b\tc d e\n\x0bz y\x0cx w v\n\nv w x y z"
    docs = spark.createDataFrame([(1, text), (2, "a b c d e\nq"), (3, None)], "doc_id long, text string")
    gone = {r["doc_id"]: r["removed"] for r in line_dedup.dedup_lines(docs).collect()}
    assert gone == {1: [1, 4], 2: [0]}
    assert not any("k1" in columns for columns, _ in stored)  # rows before equal sets are one go straight to the grouping
    lines = line_dedup.hashed_lines(docs.selectExpr("doc_id id", "0L copy", "text"))
    ranks = spark.createDataFrame([([0] * (1 << line_dedup.BUCKETS_LOG2),)], "slots array<bigint>")
    plan = line_dedup.line_sets(lines, ranks, 80)._jdf.queryExecution().analyzed().toString()
    assert "coalesce" in plan


def test_one_array_joins_a_slot_by_or(spark):
    rows = spark.createDataFrame([(3, 1), (3, 4), (0, 2), (3, 4)], "b long, v long")
    assert line_dedup._one_array(rows, 5).first()["slots"] == [2, 0, 0, 5, 0]
    marks = line_dedup._marks(spark.range(1000), "id")
    assert spark.range(1000).filter(line_dedup._marked(marks, "id")).count() == 1000
    assert spark.range(1000, 2000).filter(line_dedup._marked(marks, "id")).count() < 50
    assert marks.select(F.size("slots")).first()[0] == (1 << line_dedup.MARKS_LOG2) // 64
