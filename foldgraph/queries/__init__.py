"""Importing this package registers every query of the graph engine."""

from . import analytics, comparisons, folded_ops, patterns, surface, surroundings, topology, traversals, vectors

__all__ = ["analytics", "comparisons", "folded_ops", "patterns", "surface", "surroundings", "topology", "traversals", "vectors"]
