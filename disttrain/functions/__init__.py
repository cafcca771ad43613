"""Numeric kernels on arrays."""
