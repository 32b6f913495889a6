"""Operators for preparing training text at scale.

Nothing outside this package imports it; removing the folder leaves the motif
engine intact.
"""
