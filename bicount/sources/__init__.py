"""Sources of the motif engine."""
