"""The table-only baseline: every edge step is a join of two vectors that returns positions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..catalog import Graph
from ..operators.vec import bincount, densify, prefix_sum
from ..plans.pattern import Pattern, PatternEdge, match_flat, order_edges


def index_join(a: DataFrame, b: DataFrame) -> DataFrame:
    """(i, j): positions of equal values in two vectors, by a merge join."""
    return a.select(F.col("pos").alias("i"), "val").hint("merge").join(b.select(F.col("pos").alias("j"), "val"), "val").select("i", "j")


def hist_join(a: DataFrame, b: DataFrame) -> DataFrame:
    """The same by sorting b and counting its values: the matches of a value are one run of the sorted places."""
    counts = bincount(b)
    starts = prefix_sum(counts, exclusive=True)
    ordered = densify(b.select(F.col("pos").alias("j"), "val"), "val", "j", name="at").select("at", "j")
    runs = a.select(F.col("pos").alias("i"), F.col("val").alias("_v")).join(starts.select(F.col("pos").alias("_v"), F.col("val").alias("start")), "_v").join(counts.select(F.col("pos").alias("_v"), F.col("val").alias("n")), "_v").where("n > 0")
    return runs.select("i", F.explode(F.sequence("start", F.col("start") + F.col("n") - 1)).alias("at")).join(ordered, "at").select("i", "j")


def flat(graph: Graph, p: Pattern, keep: tuple[str, ...] = ()) -> DataFrame:
    """(kept vertices, mult) from flat rows: every edge is a merge join, all matches are listed, and only then counted."""
    required = [e for e in p.edges if e.kind == "required"]
    bound = {x for e in required for x in (e.u, e.v)}
    root = keep[0] if keep else required[0].u
    rows = match_flat(graph, Pattern(p.vertices, required), root, order_edges(Pattern(p.vertices, required), root))
    waiting = [e for e in p.edges if e.kind == "exists"]
    for e in [e for e in waiting if {e.u, e.v} & bound]:
        near, far = (e.u, e.v) if e.u in bound else (e.v, e.u)
        there = Pattern({**p.vertices, near: (p.vertices[near][0], None)}, [PatternEdge(x.u, x.label, x.v, "required", x.where) for x in _hanging(waiting, e, near, far)])
        some = match_flat(graph, there, far, order_edges(there, far)).select(near).distinct()
        rows = rows.join(some.hint("merge"), near, "left_semi")
    for e in (e for e in p.edges if e.kind == "forbidden"):
        rows = rows.join(graph.edges(e.label).select(F.col("src").alias(e.u), F.col("dst").alias(e.v)).hint("merge"), [e.u, e.v], "left_anti")
    for condition, _ in p.filters:
        rows = rows.where(condition)
    n = F.count(F.lit(1)).alias("mult")
    return rows.groupBy(*keep).agg(n) if keep else rows.agg(n)


def _hanging(edges: list[PatternEdge], first: PatternEdge, near: str, far: str) -> list[PatternEdge]:
    """The edge and those that hang on its far end."""
    out, seen = [first], {near, far}
    while True:
        more = [e for e in edges if e not in out and near not in (e.u, e.v) and {e.u, e.v} & (seen - {near})]
        if not more:
            return out
        out += more
        seen |= {x for e in more for x in (e.u, e.v)}
