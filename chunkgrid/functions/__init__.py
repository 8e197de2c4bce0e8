"""Measures, cost models and user-defined functions."""
