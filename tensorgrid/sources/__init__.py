"""Tensor sources and sinks."""
