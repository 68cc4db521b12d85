"""Distributed operators: catalog building, layouts, pruned reading and measures."""
