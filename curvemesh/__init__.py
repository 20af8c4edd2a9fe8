"""Curve-partitioned computation on sparse two-dimensional meshes, for Spark."""
