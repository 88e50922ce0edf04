"""Patterns of typed vertices and edges, and the order in which they are matched."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..catalog import EDGES, Graph
from ..operators.folded import Folded


class UnsupportedPattern(ValueError):
    """A matcher was given a feature that it lacks."""


@dataclass
class PatternEdge:
    u: str
    label: str
    v: str
    kind: str = "required"  # or optional, forbidden
    where: str | None = None


@dataclass
class Pattern:
    vertices: dict[str, tuple[str, str | None]] = field(default_factory=dict)
    edges: list[PatternEdge] = field(default_factory=list)
    filters: list[tuple[str, tuple[str, ...]]] = field(default_factory=list)

    def v(self, name: str, kind: str, where: str | None = None) -> Pattern:
        self.vertices[name] = (kind, where)
        return self

    def e(self, u: str, label: str, v: str, kind: str = "required", where: str | None = None) -> Pattern:
        """An edge from u to v; its ends' types are checked against the schema."""
        t = EDGES[label]
        for name, kind_of in ((u, t.src), (v, t.dst)):
            if self.vertices.setdefault(name, (kind_of, None))[0] != kind_of:
                raise TypeError(f"{name} is a {self.vertices[name][0]}, but {label} needs a {kind_of}")
        self.edges.append(PatternEdge(u, label, v, kind, where))
        return self

    def where(self, condition: str, *names: str) -> Pattern:
        self.filters.append((condition, names))
        return self


def choose_root(graph: Graph, p: Pattern, required: list[PatternEdge]) -> str:
    """The vertex with a predicate and the fewest rows, else the one with the fewest rows; never the end of an optional edge only."""
    ends = {x for e in required for x in (e.u, e.v)} or set(p.vertices)
    filtered = [n for n in ends if p.vertices[n][1]]

    def rows(name: str) -> int:
        kind, where = p.vertices[name]
        found = graph.vertices(kind)
        return (found.where(where) if where else found).count()

    return min(filtered or ends, key=lambda n: (rows(n), n))


def order_edges(p: Pattern, root: str) -> list[tuple[PatternEdge, str]]:
    """Edges with how each is used: expand, reverse, close or forbid; cycles close as soon as both ends are bound, optional edges come last."""
    bound, plan = {root}, []
    left = [e for e in p.edges if e.kind == "required"]
    while left:
        shut = next((e for e in left if e.u in bound and e.v in bound), None)
        if shut is not None:
            plan.append((shut, "close"))
            left.remove(shut)
            continue
        e = next((e for e in left if e.u in bound or e.v in bound), None)
        if e is None:
            raise UnsupportedPattern("the required edges do not connect the pattern")
        plan.append((e, "expand" if e.u in bound else "reverse"))
        bound |= {e.u, e.v}
        left.remove(e)
    for e in (e for e in p.edges if e.kind == "optional"):
        plan.append((e, "optional" if e.u in bound else "optional reverse"))
        bound |= {e.u, e.v}
    return plan + [(e, "forbid") for e in p.edges if e.kind == "forbidden"]


def _candidates(graph: Graph, p: Pattern, name: str) -> DataFrame | None:
    kind, where = p.vertices[name]
    return graph.vertices(kind).where(where).select("id") if where else None


def match(graph: Graph, p: Pattern, mode: str = "folded", root: str | None = None) -> Folded | DataFrame:
    """The pattern's matches: a folded result, or flat rows by one join after another.

    A required edge is a shared level unless a condition or a closing edge joins what lies beyond it with the rest.
    """
    root = root or choose_root(graph, p, [e for e in p.edges if e.kind == "required"])
    plan = order_edges(p, root)
    if mode == "flat":
        return match_flat(graph, p, root, plan)
    kind, where = p.vertices[root]
    f = Folded.start(graph, kind, root, where)
    bound, waiting = {root}, list(p.filters)
    beyond = _beyond(plan)
    joint = [{e.u, e.v} for e, how in plan if how in ("close", "forbid")] + [set(names) for _, names in p.filters]

    def settle() -> None:
        for condition, names in [w for w in waiting if set(w[1]) <= bound]:
            f.where(condition, *names)
            waiting.remove((condition, names))

    for e, how in plan:
        if how == "close":
            f.close_edge(e.u, _filtered(graph, e), e.v)
        elif how == "forbid":
            f.forbid_edge(e.u, _filtered(graph, e), e.v)
        else:
            back = "reverse" in how
            frm, to = (e.v, e.u) if back else (e.u, e.v)
            edges = _filtered(graph, e)
            ids = _candidates(graph, p, to)
            if ids is not None:
                edges = edges.join(ids.withColumnRenamed("id", "src" if back else "dst"), "src" if back else "dst", "left_semi")
            f.expand(frm, edges, to, reverse=back, optional="optional" in how, shared=not any(c & beyond[to] and c - beyond[to] for c in joint))
            bound.add(to)
        settle()
    return f


def _beyond(plan: list[tuple[PatternEdge, str]]) -> dict[str, set[str]]:
    """Each vertex that an edge of the plan leads to, with all that hangs below it."""
    out: dict[str, set[str]] = {}
    for e, how in reversed(plan):
        if how not in ("close", "forbid"):
            frm, to = (e.v, e.u) if "reverse" in how else (e.u, e.v)
            out.setdefault(to, {to})
            out.setdefault(frm, {frm}).update(out[to])
    return out


def _filtered(graph: Graph, e: PatternEdge) -> DataFrame:
    found = graph.edges(e.label)
    return found.where(e.where) if e.where else found


def match_flat(graph: Graph, p: Pattern, root: str, plan: list) -> DataFrame:
    """One flat table, each edge a merge join; the way of the table-only baseline."""
    kind, where = p.vertices[root]
    found = graph.vertices(kind)
    rows = (found.where(where) if where else found).select(F.col("id").alias(root))
    for e, how in plan:
        edges = _filtered(graph, e).select(F.col("src").alias(e.u), F.col("dst").alias(e.v))
        if how == "close":
            rows = rows.join(edges.distinct().hint("merge"), [e.u, e.v], "left_semi")
        elif how == "forbid":
            rows = rows.join(edges.hint("merge"), [e.u, e.v], "left_anti")
        else:
            frm, to = (e.v, e.u) if "reverse" in how else (e.u, e.v)
            ids = _candidates(graph, p, to)
            edges = edges.join(ids.withColumnRenamed("id", to), to, "left_semi") if ids is not None else edges
            rows = rows.join(edges.hint("merge"), frm, "left" if "optional" in how else "inner")
    for condition, _ in p.filters:
        rows = rows.where(condition)
    return rows


def count(result: Folded | DataFrame) -> DataFrame:
    return result.count() if isinstance(result, Folded) else result.agg(F.count(F.lit(1)).alias("n"))


def count_path(graph: Graph, kind: str, steps: list[tuple[str, bool]], where: Column | str | None = None) -> list[DataFrame]:
    """Matches of a path counted level by level when only their number is asked: (id, mult) after each step.

    Equal vertices of a level are one row, so a level is never larger than its vertex type, whatever the number of matches.
    """
    found = graph.vertices(kind)
    level = (found.where(where) if where is not None else found).select("id", F.lit(1).cast("long").alias("mult"))
    out = [level]
    for label, reverse in steps:
        src, dst = ("dst", "src") if reverse else ("src", "dst")
        edges = graph.edges(label).select(F.col(src).alias("id"), F.col(dst).alias("to"))
        level = level.join(edges, "id").groupBy(F.col("to").alias("id")).agg(F.sum("mult").alias("mult"))
        out.append(level)
    return out
