"""Partitioners, the two-level layout, block pruning and the cost rule."""
