"""Patterns folded onto some of their vertices, against the flat matches of the table-only baseline."""

import pytest

from foldgraph.baselines.relational import flat
from foldgraph.catalog import Graph
from foldgraph.plans.fold import count, fold
from foldgraph.plans.pattern import Pattern, UnsupportedPattern
from foldgraph.storage import kept
from foldgraph.workloads import lsqb

from .conftest import rows_of


def counts(g, p, keep):
    return rows_of(fold(g, p, keep), [*keep, "mult"]), rows_of(flat(g, p, keep), [*keep, "mult"])


@pytest.mark.parametrize("keep", [(), ("c1",), ("c1", "c2"), ("o1", "c2")])
def test_cycle_kept_at_any_vertices(spark, sf, keep):
    p = Pattern().e("o1", "REPLY_TO", "o2").e("c1", "PLACED", "o1").e("c2", "PLACED", "o2").e("c1", "KNOWS", "c2")
    folded, listed = counts(Graph(spark, sf), p, keep)
    assert folded == listed and folded


def test_branches_that_must_exist_and_must_not(spark, sf):
    g = Graph(spark, sf)
    p = Pattern().v("b", "Brand", "id = 7").e("c", "PLACED", "o").e("o", "HAS_TAG", "p", "exists").e("p", "OF_BRAND", "b", "exists")
    folded, listed = counts(g, p, ("c",))
    assert folded == listed and folded
    p = Pattern().e("r", "REPLY_TO", "o").e("o", "HAS_TAG", "t").e("r", "HAS_TAG", "t", "forbidden")
    for keep in ((), ("o",), ("r", "t")):
        folded, listed = counts(g, p, keep)
        assert folded == listed


def test_differences_of_counts_where_vertices_are_folded_away(spark, sf):
    g = Graph(spark, sf)
    p = lambda: Pattern().e("a", "KNOWS", "b").e("b", "KNOWS", "c").where("a <> c", "a", "c").e("a", "KNOWS", "c", "forbidden")
    for keep in ((), ("b",), ("a",), ("a", "c")):
        folded, listed = counts(g, p(), keep)
        assert folded == listed


def test_parallel_edges_count_each_and_close_once(spark, sf):
    g = Graph(spark, sf)
    p = Pattern().e("o", "CONTAINS", "p").e("c", "PLACED", "o")
    assert count(g, p).first()["n"] == spark.read.parquet(f"{sf}/lineitem.parquet").count()
    p = Pattern().e("o", "CONTAINS", "p").e("o", "HAS_TAG", "p")
    assert count(g, p).first()["n"] == g.edges("HAS_TAG").count()


def test_what_can_not_be_folded_is_refused(spark, sf):
    g = Graph(spark, sf)
    with pytest.raises(UnsupportedPattern):
        fold(g, Pattern().e("o", "HAS_TAG", "p").e("o", "HAS_TAG", "q").where("p + q > 3", "p", "q"))
    with pytest.raises(UnsupportedPattern):
        fold(g, Pattern().e("a", "PLACED", "b").e("c", "HAS_TAG", "d"))
    with pytest.raises(UnsupportedPattern):
        fold(g, Pattern().e("o", "HAS_TAG", "p").e("l", "LIKES", "o", "optional"), ("l",))


def test_branches_become_counts_before_they_meet(spark, sf):
    plan = count(Graph(spark, sf), lsqb.patterns()["q4"])._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Aggregate") >= 4 and "Cartesian" not in plan


def test_derived_edges_are_stored_once(spark, tmp_path):
    made = []

    def make():
        made.append(1)
        return spark.range(5)

    for n in (3, 4):
        spark.range(n).write.mode("overwrite").parquet(f"{tmp_path}/t.parquet")
        for _ in range(2):
            assert kept(spark, str(tmp_path), ("t",), "x", make).count() == 5
    assert len(made) == 2
