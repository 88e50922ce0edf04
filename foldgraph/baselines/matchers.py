"""The two stand-alone matchers: one extends candidates vertex by vertex, one filters candidates for each edge first.

Both lack optional and forbidden edges and refuse them, as the reference's do.  They keep pairs of vertices, so edge types
that may hold a pair several times can't be counted and are refused too.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..catalog import Graph
from ..plans.fold import PARALLEL
from ..plans.pattern import Pattern, PatternEdge, UnsupportedPattern, order_edges


def supports(p: Pattern) -> bool:
    return all(e.kind == "required" and e.label not in PARALLEL for e in p.edges)


def _check(p: Pattern) -> None:
    if not supports(p):
        raise UnsupportedPattern("this matcher has no optional, forbidden or parallel edges")


def _edges(graph: Graph, e: PatternEdge) -> DataFrame:
    found = graph.edges(e.label)
    return (found.where(e.where) if e.where else found).select(F.col("src").alias(e.u), F.col("dst").alias(e.v)).distinct()


def match_by_vertices(graph: Graph, p: Pattern, root: str) -> DataFrame:
    """Left-deep: candidates of each vertex are those on all of its edges, then one edge after another is joined."""
    _check(p)
    sides: dict[str, list[DataFrame]] = {}
    for e in p.edges:
        for x in (e.u, e.v):
            sides.setdefault(x, []).append(_edges(graph, e).select(x).distinct())
    candidates = {}
    for x, lists in sides.items():
        found = lists[0]
        for other in lists[1:]:
            found = found.join(other, x, "left_semi")
        candidates[x] = found
    rows = candidates[root]
    for e, how in order_edges(p, root):
        pairs = _edges(graph, e)
        if how == "close":
            rows = rows.join(pairs, [e.u, e.v], "left_semi")
        else:
            frm, to = (e.v, e.u) if how == "reverse" else (e.u, e.v)
            rows = rows.join(pairs.join(candidates[to], to, "left_semi"), frm)
    return _filtered(rows, p)


def edge_candidates(graph: Graph, p: Pattern, rounds: int = 2) -> dict[int, DataFrame]:
    """Pairs for each pattern edge, cut down by semi-joins with the edges that share a vertex."""
    _check(p)
    pairs = {i: _edges(graph, e) for i, e in enumerate(p.edges)}
    for _ in range(rounds):
        for i, e in enumerate(p.edges):
            for j, f in enumerate(p.edges):
                for x in {e.u, e.v} & {f.u, f.v} if i != j else ():
                    pairs[i] = pairs[i].join(pairs[j].select(x).distinct(), x, "left_semi")
        pairs = {i: _cut(d) for i, d in pairs.items()}
    return pairs


def _cut(df: DataFrame) -> DataFrame:
    from ..storage import stored

    return stored(df)


def match_by_edges(graph: Graph, p: Pattern, root: str, rounds: int = 1) -> DataFrame:
    pairs = edge_candidates(graph, p, rounds)
    number = {id(e): i for i, e in enumerate(p.edges)}
    rows = None
    for e, _ in order_edges(p, root):
        here = pairs[number[id(e)]]
        rows = here if rows is None else rows.join(here, [x for x in (e.u, e.v) if x in rows.columns])
    return _filtered(rows, p)


def _filtered(rows: DataFrame, p: Pattern) -> DataFrame:
    for condition, _ in p.filters:
        rows = rows.where(condition)
    return rows
