"""Cost measures that do not depend on the machine: cells of folded and flat results, bounds, and what each method supports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .baselines.matchers import supports
from .catalog import Graph
from .plans.pattern import count_path
from .workloads import lsqb


def path_cells(g: Graph) -> tuple[int, int]:
    """Folded and flat cells of the eight-vertex path: its levels' lengths together, and columns times matches."""
    levels = [d.agg(F.coalesce(F.sum("mult"), F.lit(0)).cast("long")).first()[0] for d in count_path(g, "Region", lsqb.Q1_STEPS)]
    return sum(levels), len(levels) * levels[-1]


def tree_cells(g: Graph) -> tuple[int, int]:
    """Folded and flat cells of the star."""
    f = lsqb.q4_tree(g)
    return f.cells(), 5 * f.count().first()["n"]


def hop_cells(g: Graph) -> tuple[int, int]:
    """Folded and flat cells of the two-hop path with the first and third customer different."""
    k = g.edges("KNOWS").select("src", "dst")
    customers = g.table("customer").count()
    two = k.toDF("a", "b").join(k.toDF("b", "c"), "b").where("a <> c")
    interest = g.edges("INTERESTED_IN").groupBy(F.col("src").alias("c")).agg(F.count(F.lit(1)).alias("n"))
    hops, matches = two.join(interest, "c", "left").agg(F.count(F.lit(1)), F.sum(F.coalesce("n", F.lit(0)))).first()
    return customers + k.count() + hops + matches, 4 * matches


def storage_cells(edges: DataFrame, n: int) -> list[tuple[str, int]]:
    """Numbers that each form of a topology holds."""
    m, sources = edges.agg(F.count(F.lit(1)), F.count_distinct("src")).first()
    return [("clustered", m + 2 * sources), ("offsets", m + n + 1), ("edge_table", 2 * m), ("matrix", n * n)]


def support_matrix() -> list[tuple[str, str, bool]]:
    """(pattern, method, whether it can run)."""
    out = []
    for name, p in lsqb.patterns().items():
        out += [(name, m, True) for m in ("folded", "flat")] + [(name, m, supports(p)) for m in ("matcher_by_vertices", "matcher_by_edges")]
    return out
