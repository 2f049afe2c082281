"""Experiments and named queries built from the operators."""
