"""Queries of the relational surface on rows where they went wrong."""

from partflow import relational


def test_aggregates_are_rounded_and_not_cut(spark, tmp_path):
    import duckdb

    # Standard deviations of 0.0029 and 0.0057: times 10000 they are a little less than 29 and 57.
    rows = [("F", 0.0, 1), ("F", 0.0029 * 2**0.5, 2), ("O", 0.0, 1), ("O", 0.0057 * 2**0.5, 2)]
    spark.createDataFrame(rows, "l_linestatus string, l_quantity double, l_linenumber int").coalesce(1).write.parquet(f"{tmp_path}/lineitem.parquet")
    base = duckdb.connect()
    base.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path}/lineitem.parquet/*.parquet'")
    want = sorted(base.sql(relational.SQL["op_agg_stats"]).fetchall())
    assert want == [("F", 29, 0, 10000), ("O", 57, 0, 10000)]
    assert sorted(map(tuple, relational.QUERIES["op_agg_stats"](spark, str(tmp_path)).collect())) == want


def check(spark, name, folder="/root/testdata/sf0.001"):
    """The query equals its SQL, and its SQL names a given table."""
    import duckdb

    import __spark_entry__ as entry

    sql = entry.oracle_sql()[name]
    tables = [t for t in ("customer", "orders", "lineitem") if t in sql]
    assert tables
    base = duckdb.connect()
    for t in tables:
        base.sql(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    want = sorted(base.sql(sql).fetchall())
    assert want and sorted(map(tuple, entry.queries()[name](spark, folder).collect())) == want


def test_exact_tiny_edgecut_reads_a_table(spark):
    check(spark, "exact_tiny_edgecut")


def test_exact_tiny_migration_reads_a_table(spark):
    check(spark, "exact_tiny_migration")


def test_exact_tiny_vertexcut_reads_a_table(spark):
    check(spark, "exact_tiny_vertexcut")


def test_fn_updates_json_reads_a_table(spark):
    check(spark, "fn_updates_json")


def test_op_recursive_cte_reads_a_table(spark):
    check(spark, "op_recursive_cte")
