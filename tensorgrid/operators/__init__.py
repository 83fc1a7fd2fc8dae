"""Tensor operators: algebra, indexing, layouts, kernels and the fitting loop."""
