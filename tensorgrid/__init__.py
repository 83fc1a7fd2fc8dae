"""Sparse tensor factorisation on Spark: grid layouts, alternating least squares, measures."""
