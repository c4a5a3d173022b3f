"""Streaming of the graph-structure engine."""
