"""Column expressions, numpy kernels and registered functions."""
