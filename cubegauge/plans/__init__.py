"""Cube declarations, group-by lattices, flat views, workloads and guidance."""
