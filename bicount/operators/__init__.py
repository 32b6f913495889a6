"""Counting, sampling and measuring operators on bipartite graphs."""
