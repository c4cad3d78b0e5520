"""Sharded suffix-tree index: suffix order, branch structure, disk layout and maintenance."""
