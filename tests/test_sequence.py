"""Rows in a global order meet the rows after them without a copy of the table in one place."""

from pyspark.sql import functions as F

from partflow.sources.graphs import successors


def test_successors_are_not_broadcast(spark):
    rows = spark.createDataFrame([(9 - i, i * i) for i in range(10)], "at long, x long")
    got = successors(rows, [F.col("at")], "x", "rows")
    assert "SortMergeJoin [place" in got._jdf.queryExecution().executedPlan().toString()
    assert sorted((r["a"], r["b"]) for r in got.collect()) == [((i + 1) ** 2, i * i) for i in range(9)]
