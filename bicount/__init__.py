"""Counting and estimating small motifs in large bipartite graphs, as DataFrame plans."""
