"""Plans of the graph-structure engine."""
