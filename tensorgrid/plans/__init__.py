"""Measures, cost models and plan reports."""
