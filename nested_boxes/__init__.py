"""Exact similarity search with a tree of nested subspace boxes, for Spark."""
