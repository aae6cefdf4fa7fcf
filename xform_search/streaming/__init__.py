"""Streams of queries, vectors and kernels."""
