"""Geometry kernels and their SQL names."""
