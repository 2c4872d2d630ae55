"""Column builders and exact driver kernels."""
