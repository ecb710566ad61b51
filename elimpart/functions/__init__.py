"""Array kernels and SQL functions."""
