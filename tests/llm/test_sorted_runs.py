"""The merge of digest runs is a merge of sorted rows, and it keeps whole rows."""

from __future__ import annotations

from cohesion.llm import exact_dedup


def test_runs_are_merged_in_digest_order(spark):
    docs = spark.createDataFrame([(i, f"t{i % 7}") for i in range(100)], "doc_id long, text string").repartition(6)
    merged = exact_dedup.merge_runs(exact_dedup._digested(docs, "doc_id", "text"), runs=8, fan_in=2)
    plan = merged._jdf.queryExecution().executedPlan().toString()
    assert "HashAggregate" not in plan and plan.count("SortAggregate") >= 2 * 3
    assert plan.count("Exchange hashpartitioning(run") >= 3 and "Python" not in plan and "ArrowEval" not in plan
    assert sorted((r.keep_id, r.group_size) for r in merged.collect()) == sorted((max(range(k, 100, 7)), len(range(k, 100, 7))) for k in range(7))


def test_kept_rows_are_whole(spark):
    rows = [(1, "a", {"x": 1}, 5), (2, "a", {"x": 2}, 6), (2, "a", {"x": 2}, 6), (None, "b", None, None), (4, None, {"y": 3}, 8), (3, "", {"y": 4}, 9)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, size map<string,int>, digest int")
    left = exact_dedup.distinct_documents(docs)
    assert left.columns == docs.columns
    assert {(r.doc_id, r.text, str(r.size), r.digest) for r in left.collect()} == {(2, "a", "{'x': 2}", 6), (None, "b", "None", None), (4, None, "{'y': 3}", 8)}
    assert left.count() == 3
    smallest = exact_dedup.distinct_documents(docs, keep="min")
    assert {r.doc_id for r in smallest.collect()} == {1, None, 3}
    assert exact_dedup.distinct_documents(docs.limit(0)).count() == 0


def test_kept_rows_come_from_the_merge_of_runs(spark):
    docs = spark.createDataFrame([(i, f"t{i % 7}") for i in range(100)], "doc_id long, text string").repartition(6)
    left = exact_dedup.distinct_documents(docs)
    plan = left._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning(run") >= 3 and "HashAggregate" not in plan
    assert sorted(r.doc_id for r in left.collect()) == [r for r in range(93, 100)]
