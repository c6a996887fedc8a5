"""Recursive SQL over a given table."""

from tagscope import relational


def test_recursion_walks_the_orders(spark, tmp_path):
    keys = [1, 1, 2, 4, 4, 4, 8, 3, 5, 32]  # nobody bought under 16
    spark.createDataFrame([*enumerate(keys)], "o_orderkey long, o_custkey long").write.parquet(f"file://{tmp_path}/orders.parquet")
    found = relational.QUERIES["sql_recursive"](spark, f"file://{tmp_path}").collect()
    assert sorted(map(tuple, found)) == [(1, 1, 2), (2, 2, 1), (3, 4, 3), (4, 8, 1)]


def test_recursion_ends_after_twelve(spark, tmp_path):
    spark.range(5000).selectExpr("id as o_orderkey", "id as o_custkey").write.parquet(f"file://{tmp_path}/orders.parquet")
    found = relational.QUERIES["sql_recursive"](spark, f"file://{tmp_path}").collect()
    assert sorted(map(tuple, found)) == [(k + 1, 2**k, 1) for k in range(12)]
