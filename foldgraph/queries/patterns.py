"""Queries of the micro benchmark in folded, general and flat form, and of the flagship."""

from __future__ import annotations

from ..catalog import EDGES_SQL, Graph
from ..plans.pattern import count, match
from ..plans.text import parse
from ..registry import query
from ..workloads import lsqb


@query("flagship", EDGES_SQL + "SELECT t.dst part, count(*) matches FROM has_tag t JOIN placed p ON p.dst = t.src JOIN likes l ON l.dst = t.src JOIN reply_to r ON r.dst = t.src GROUP BY 1")
def _(spark, d):
    return lsqb.q4_tree(Graph(spark, d)).aggregate(["p"], matches=("count", None)).withColumnRenamed("p", "part")


for _q in lsqb.SQL:
    query(f"lsqb_{_q}", lsqb.SQL[_q])(lambda spark, d, q=_q: lsqb.folded_count(Graph(spark, d), q))
    query(f"fast_{_q}", lsqb.SQL[_q])(lambda spark, d, q=_q: lsqb.formula_count(Graph(spark, d), q))
    query(f"base_flat_{_q}", lsqb.SQL[_q])(lambda spark, d, q=_q: count(match(Graph(spark, d), lsqb.patterns()[q], "flat", root={"q1": "g", "q2": "o1", "q3": "a", "q4": "o", "q5": "r", "q6": "c1", "q7": "o", "q8": "r", "q9": "c1"}[q])))

for _q, _root in (("q1", "g"), ("q2", "o1"), ("q3", "a"), ("q4", "o"), ("q5", "r"), ("q6", "c1"), ("q7", "o"), ("q8", "r"), ("q9", "c1")):
    query(f"pat_general_{_q}", lsqb.SQL[_q])(lambda spark, d, q=_q, r=_root: count(match(Graph(spark, d), lsqb.patterns()[q], root=r)))

for _q in ("q4", "q5", "q6", "q7", "q8", "q9"):
    query(f"lsqb_nested_{_q}", lsqb.SQL[_q])(lambda spark, d, q=_q: lsqb.nested_count(Graph(spark, d), q))


@query("pat_text", lsqb.SQL["q5"])
def _(spark, d):
    """A pattern given as text."""
    g = Graph(spark, d)
    return count(match(g, parse("(r)-[REPLY_TO]->(o), (o)-[HAS_TAG]->(p1), (r)-[HAS_TAG]->(p2) WHERE p1 <> p2"), root="r"))
