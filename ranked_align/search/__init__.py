"""Bound-driven search over the index, and its variants."""
