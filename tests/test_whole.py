"""No query keeps to a subset of its starts, and every start is reached."""

import re

from foldgraph import registry


def test_no_query_on_a_subset_of_starts():
    sql = registry.oracle_sql()
    for name in [n for n in sql if n.startswith(("tree_", "pat_", "nbr_", "trav_", "key_"))] + ["fn_array_hof", "op_join_interval", "op_sort_multi"]:
        assert not re.search(r"\b(?!p \+ r)[\w.]+ % (?!5)\d+ = 0|LIMIT 200", sql[name]), name


def test_all_starts_are_reached(spark, sf):
    queries = registry.queries()
    orders = spark.read.parquet(f"{sf}/orders.parquet").count()
    assert queries["pat_optional"](spark, sf).count() == orders
    assert queries["key_sort_equiv"](spark, sf).count() == queries["op_sort_multi"](spark, sf).count() == orders
