"""Vector kernels and column functions."""
