"""Numerical building blocks, hash families, collision theory and SQL functions."""
