"""Distributed grouped aggregation on Spark: algebra, plans, strategies, measures."""
