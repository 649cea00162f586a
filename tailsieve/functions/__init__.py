"""Kernels and functions on vectors and matrices."""
