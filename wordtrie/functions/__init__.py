"""Numeric kernels and the column functions around them."""
