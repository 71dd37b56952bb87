"""Keeping a graph partition good while the graph changes, on Spark."""
