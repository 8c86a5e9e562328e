"""Subgroup divergence with hierarchical items, on Spark."""
