"""Patterns as text: ``(a)-[LABEL]->(b), (b)-[?LABEL]->(c), (a)-[!LABEL]->(c) WHERE a <> c AND (a + c) % 2 = 0``.

``?`` marks an optional edge and ``!`` a forbidden one; a vertex may have a predicate, as in ``(o: o_totalprice > 10)``.
"""

from __future__ import annotations

import re

from ..catalog import EDGES
from .pattern import Pattern

_EDGE = re.compile(r"\(\s*(\w+)\s*(?::([^()]*))?\)\s*-\[\s*([?!]?)\s*(\w+)\s*\]->\s*\(\s*(\w+)\s*(?::([^()]*))?\)")
_KINDS = {"": "required", "?": "optional", "!": "forbidden"}


def parse(text: str) -> Pattern:
    head, _, tail = text.partition(" WHERE ")
    p, at = Pattern(), 0
    for m in _EDGE.finditer(head):
        if head[at : m.start()].strip(" ,\n"):
            raise ValueError(f"not understood: {head[at : m.start()]!r}")
        u, u_where, kind, label, v, v_where = m.groups()
        if label not in EDGES:
            raise KeyError(f"no edge type {label}")
        for name, where, type_ in ((u, u_where, EDGES[label].src), (v, v_where, EDGES[label].dst)):
            if where:
                p.v(name, type_, where.strip())
        p.e(u, label, v, _KINDS[kind])
        at = m.end()
    if head[at:].strip(" ,\n") or not p.edges:
        raise ValueError(f"not understood: {head[at:]!r}")
    for condition in filter(None, map(str.strip, re.split(r"\bAND\b", tail))):
        p.where(condition, *[n for n in p.vertices if re.search(rf"\b{n}\b", condition)])
    return p
