"""Typed property-graph queries on Spark, with pattern matches kept folded until rows are needed."""
