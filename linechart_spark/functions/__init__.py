"""Geometry kernels and SQL functions."""
