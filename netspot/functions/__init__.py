"""Scalar statistics as columns, and array kernels."""
