"""Exact kernels that count the triangles on every edge."""
