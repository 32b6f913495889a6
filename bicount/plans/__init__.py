"""Plans of the motif engine."""
