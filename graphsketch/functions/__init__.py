"""Functions of the graph-structure engine."""
