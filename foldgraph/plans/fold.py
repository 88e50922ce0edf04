"""Matches of a pattern folded onto a few of its vertices: (kept vertices, mult), mult being how many matches a row stands for.

Every edge is a factor (its ends, mult).  A vertex that nothing is asked of is folded away: the factors that hold it are
joined, and their products added up over it, so a branch is a count at the vertex it hangs on before anything repeats it.
Rewrites before any join:

* predicates of vertices and edges are applied where the vertex first occurs, and a factor whose ends are all bound cuts
  the rows at once (filter before expand, semi-join of roots);
* ``a <> b`` and forbidden edges between vertices that are folded away are differences of counts: all matches, less those
  with a and b one vertex, or with the edge; so neither needs the two branches side by side;
* optional and ``exists`` branches are folded on their own, to a count of at least one or to a set of vertices;
* a vertex with one edge at most of each kept end (``ONE_OF_SRC``, ``ONE_OF_DST``) is dropped without adding up: rows that a
  table repeats all the same are added up later, as sums go through products.

Parallel edges count each, but in a cycle, where an edge only closes, once.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..catalog import Graph
from .pattern import Pattern, PatternEdge, UnsupportedPattern

#: Edge types that may hold one pair several times.
PARALLEL = {"CONTAINS", "LIKES", "PERFORMED", "LINKS_TO"}
#: Edge types with one edge at most for each source, and for each target.
ONE_OF_SRC = {"IN_REGION", "LIVES_IN", "BASED_IN", "OF_BRAND", "REPLY_TO", "IN_THREAD", "FOLLOWS"}
ONE_OF_DST = {"PLACED", "CONTAINER_OF", "PERFORMED"}


@dataclass
class Factor:
    """Rows over some vertices; each of ``keys`` is in one row at most, so a join on it makes no more rows."""

    rows: DataFrame
    on: frozenset[str]
    keys: frozenset[str] = frozenset()


def fold(graph: Graph, p: Pattern, keep: tuple[str, ...] = ()) -> DataFrame:
    """Rows (kept vertices, mult), a row for each combination that has matches; without kept vertices one row."""
    plain, after = [], []
    for condition, names in p.filters:
        sides = [x.strip() for x in condition.split("<>")]
        (plain if len(sides) == 2 and set(sides) == set(names) else after).append((condition, tuple(sides) if len(sides) == 2 else names))
    if any(not set(names) <= set(keep) for _, names in after):
        raise UnsupportedPattern("a predicate across branches needs its vertices kept")
    banned = [e for e in p.edges if e.kind == "forbidden"]
    inner = [(a, b) for _, (a, b) in plain if not {a, b} <= set(keep)]
    lost = [e for e in banned if not {e.u, e.v} <= set(keep)]
    base = Pattern(dict(p.vertices), [e for e in p.edges if e.kind != "forbidden"])
    rows = _signed(graph, base, keep, inner, lost)
    for condition, names in [*after, *(f for f in plain if set(f[1]) <= set(keep))]:
        rows = rows.where(condition)
    for e in (e for e in banned if e not in lost):
        rows = rows.join(_edge(graph, e).rows.drop("mult"), [e.u, e.v], "left_anti")
    return rows


def count(graph: Graph, p: Pattern) -> DataFrame:
    """One row, n: how many matches there are."""
    return fold(graph, p).select(F.col("mult").alias("n"))


def _signed(graph: Graph, p: Pattern, keep: tuple[str, ...], differ: list[tuple[str, str]], banned: list[PatternEdge]) -> DataFrame:
    terms = [(1, p, {})]
    for a, b in differ:
        terms += [(-sign, _merged(q, *_named(a, b, one, keep)), one | {_named(a, b, one, keep)[1]: _named(a, b, one, keep)[0]}) for sign, q, one in terms if _named(a, b, one, keep)[0] != _named(a, b, one, keep)[1]]
    for e in banned:
        terms += [(-sign, Pattern(dict(q.vertices), [*q.edges, replace(e, u=_now(e.u, one), v=_now(e.v, one), kind="closing")]), one) for sign, q, one in terms]
    if len(terms) == 1:
        return _eliminate(graph, p, keep)
    out = None
    for sign, q, _ in terms:
        rows = _eliminate(graph, q, keep).withColumn("mult", F.col("mult") * sign)
        out = rows if out is None else out.unionByName(rows)
    return _summed(out, list(keep)).where("mult > 0" if keep else "true")


def _now(x: str, one: dict[str, str]) -> str:
    while x in one:
        x = one[x]
    return x


def _named(a: str, b: str, one: dict[str, str], keep: tuple[str, ...]) -> tuple[str, str]:
    """The two vertices as they are called by now, the one to stay first."""
    a, b = _now(a, one), _now(b, one)
    return (b, a) if b in keep else (a, b)


def _merged(p: Pattern, a: str, b: str) -> Pattern:
    """The pattern with b and a one vertex, called a."""
    name = lambda x: a if x == b else x
    kind, where = p.vertices[a]
    other = p.vertices[b][1]
    both = " AND ".join(f"({w})" for w in (where, other) if w) or None
    return Pattern({x: v for x, v in p.vertices.items() if x != b} | {a: (kind, both)}, [replace(e, u=name(e.u), v=name(e.v)) for e in p.edges])


def _edge(graph: Graph, e: PatternEdge, once: bool = False) -> Factor:
    found = graph.edges(e.label)
    found = found.where(e.where) if e.where else found
    if e.u == e.v:
        rows, on = found.where("src = dst").select(F.col("src").alias(e.u)), {e.u}
    else:
        rows, on = found.select(F.col("src").alias(e.u), F.col("dst").alias(e.v)), {e.u, e.v}
    if once and e.label in PARALLEL:
        rows = rows.distinct()
    keys = on if len(on) == 1 else {x for x, one in ((e.u, ONE_OF_SRC), (e.v, ONE_OF_DST)) if e.label in one}
    return Factor(rows.withColumn("mult", F.lit(1).cast("long")), frozenset(on), frozenset(keys))


def _reached(edges: list[PatternEdge], start: str) -> set[str]:
    seen, todo = {start}, [start]
    while todo:
        x = todo.pop()
        for e in edges:
            for a, b in ((e.u, e.v), (e.v, e.u)):
                if a == x and b not in seen:
                    seen.add(b)
                    todo.append(b)
    return seen


def _branch(graph: Graph, p: Pattern, e: PatternEdge, core: set[str], keep: tuple[str, ...]) -> Factor:
    """An optional or ``exists`` edge with all that hangs on its far end, folded onto its near end."""
    near, far = (e.u, e.v) if e.u in core else (e.v, e.u)
    rest = [x for x in p.edges if x is not e]
    below = _reached([x for x in rest if near not in (x.u, x.v)], far)
    if near not in core or below & (core | set(keep)):
        raise UnsupportedPattern("an optional branch must hang on one required vertex and be folded away")
    own = [x for x in rest if {x.u, x.v} <= below]
    sub = Pattern({x: p.vertices[x] for x in {near, *below}}, [replace(e, kind="required"), *own])
    sub.vertices[near] = (p.vertices[near][0], None)
    rows = _eliminate(graph, sub, (near,))
    return Factor(rows.withColumn("mult", F.lit(1).cast("long")) if e.kind == "exists" else rows, frozenset({near}), frozenset({near}))


def _product(a: Factor, b: Factor, how: str = "inner") -> Factor:
    keys = sorted(a.on & b.on)
    right = b.rows.withColumnRenamed("mult", "_m")
    rows = a.rows.join(right, keys, how) if keys else a.rows.crossJoin(right)  # without keys one side is one row
    return Factor(rows.withColumn("mult", F.col("mult") * F.coalesce("_m", F.lit(1))).drop("_m"), a.on | b.on)


def _keys(x: str, held: list[Factor], on: frozenset[str]) -> frozenset[str]:
    """Vertices of which each is in one row of the held factors' product over x: it fixes x, and x all else."""
    return frozenset(z for z in on if any(z in f.keys and x in f.on and all(x in o.keys or o.on <= f.on for o in held if o is not f) for f in held))


def _summed(rows: DataFrame, keys: list[str]) -> DataFrame:
    total = F.coalesce(F.sum("mult"), F.lit(0)).cast("long").alias("mult")
    return rows.groupBy(*keys).agg(total) if keys else rows.agg(total)


def _eliminate(graph: Graph, p: Pattern, keep: tuple[str, ...]) -> DataFrame:
    required = [e for e in p.edges if e.kind in ("required", "closing")]
    extra = [e for e in p.edges if e.kind in ("optional", "exists")]
    core = {x for e in required for x in (e.u, e.v)}
    if not required:
        raise UnsupportedPattern("a pattern needs a required edge")
    if _reached(required, required[0].u) != core or not set(keep) <= core:
        raise UnsupportedPattern("the required edges do not connect the pattern and its kept vertices")
    factors = []
    for e in required:
        others = [x for x in required if x is not e]
        in_cycle = e.u != e.v and e.v in _reached(others, e.u)
        factors.append(_edge(graph, e, once=in_cycle or e.kind == "closing"))
    for x in sorted(core):
        kind, where = p.vertices[x]
        if where:
            factors.append(Factor(graph.vertices(kind).where(where).select(F.col("id").alias(x), F.lit(1).cast("long").alias("mult")), frozenset({x}), frozenset({x})))
    loose: list[Factor] = []
    for e in extra:
        if e.u in core or e.v in core:
            (loose if e.kind == "optional" else factors).append(_branch(graph, p, e, core, keep))
    left = sorted(core - set(keep))
    while left:
        def cost(x: str) -> tuple:
            held = [f for f in factors if x in f.on]
            scope = frozenset().union(*(f.on for f in held)) - {x}
            growth = max(0, sum(x not in f.keys for f in held) - 1)
            return growth, len(scope), len(held), x

        x = min(left, key=cost)
        left.remove(x)
        held = [f for f in factors if x in f.on]
        now, factors = _joined(list(held), [f for f in factors if x not in f.on])
        for o in [o for o in loose if x in o.on]:
            now = _product(now, o, "left")
        loose = [o for o in loose if x not in o.on]
        on = now.on - {x}
        rows = now.rows.select(*sorted(on), "mult")
        single = _keys(x, held, on)
        factors.append(Factor(rows if on and on <= single else _summed(rows, sorted(on)), on, on) if len(on) <= 1 else Factor(rows, on, single))
    now, _ = _joined(factors, [])
    for o in loose:
        now = _product(now, o, "left")
    return _summed(now.rows, list(keep)).select(*keep, "mult")


def _joined(held: list[Factor], others: list[Factor]) -> tuple[Factor, list[Factor]]:
    """The held factors as one, small scopes first; of the others those that it binds cut it at once and are used up."""
    held = sorted(held, key=lambda f: len(f.on))
    now = held.pop(0)
    while True:
        bound = [f for f in held + others if f.on and f.on <= now.on]
        for f in bound:
            now = _product(now, f)
            (held if f in held else others).remove(f)
        if not held:
            return now, others
        k = next((i for i, f in enumerate(held) if f.on & now.on), 0)
        now = _product(now, held.pop(k))
