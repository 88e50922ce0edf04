"""The support matrix speaks of the given tables."""

from foldgraph import registry


def test_the_support_matrix_counts_the_tables_edges(spark, sf):
    rows = {(r["pattern"], r["method"]): r for r in registry.queries()["cost_support_matrix"](spark, sf).collect()}
    assert len(rows) == 36 and not rows["q7", "matcher_by_edges"]["supported"] and rows["q7", "flat"]["supported"]
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey", "l_partkey").distinct().count()
    assert all(rows[q, "folded"]["edges"] > lines for q in ("q1", "q4", "q5", "q7", "q8"))
