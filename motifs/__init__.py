"""Recurring labelled patterns in large collections of graphs, found with Spark."""
