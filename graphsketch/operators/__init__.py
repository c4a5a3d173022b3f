"""Operators of the graph-structure engine."""
