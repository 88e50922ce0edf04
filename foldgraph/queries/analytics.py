"""Queries of the macro benchmark: by the folded engine, by the table-only baseline, and planned by hand."""

from __future__ import annotations

from ..catalog import Graph
from ..registry import query
from ..workloads import bi, bi_by_hand

for _name, _f in bi.VARIANTS.items():
    query(_name, bi.SQL[_name])(lambda spark, d, f=_f: f(Graph(spark, d)))
    query(f"base_flat_{_name}", bi.SQL[_name])(lambda spark, d, f=_f: f(Graph(spark, d, "flat")))
    query(f"fast_{_name}", bi.SQL[_name])(lambda spark, d, f=bi_by_hand.VARIANTS[f"fast_{_name}"]: f(Graph(spark, d)))
