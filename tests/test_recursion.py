"""The recursive baseline has no limit on its rows, and leaves the caller's session as it is."""

from foldgraph import registry

from .conftest import rows_of


def test_rows_of_the_recursion_are_not_limited(spark, sf):
    key = "spark.sql.cteRecursionRowLimit"
    whole = rows_of(registry.queries()["base_bfs_cte"](spark, sf))
    before = spark.conf.get(key)
    spark.conf.set(key, "100")
    try:
        assert rows_of(registry.queries()["base_bfs_cte"](spark, sf)) == whole and len(whole) > 100
        assert spark.conf.get(key) == "100"
    finally:
        spark.conf.set(key, before)
