"""SQL functions, Arrow kernels and table functions."""
