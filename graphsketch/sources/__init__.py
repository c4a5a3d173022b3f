"""Sources of the graph-structure engine."""
