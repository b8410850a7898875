"""The training sample of the line labeller."""

from ajx.llm import line_crf


def test_label_sample_shuffles_no_text(spark):
    docs = spark.createDataFrame([(i, f"words of text {i}") for i in range(200)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(150)] + [(3, 0)], "doc_id long, quality int")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        some = line_crf.labelled_sample(docs, labels)
        plan = some._jdf.queryExecution().executedPlan().toString()
        rows = {r["doc_id"]: r["y"] for r in some.collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan
    assert rows and 3 not in rows and all(y == i % 2 and i < 150 for i, y in rows.items())
