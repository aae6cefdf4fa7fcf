"""Searches, indexes, baselines, measures and the relational surface."""
