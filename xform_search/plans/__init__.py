"""Reductions of special problems to one form, and the choice of method."""
