"""Functions of the motif engine."""
