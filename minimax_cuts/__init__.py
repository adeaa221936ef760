"""Minimax partitioning of interval sets on Spark."""
