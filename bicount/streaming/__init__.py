"""Streaming of the motif engine."""
