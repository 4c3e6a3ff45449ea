"""Combiners and list kernels."""
