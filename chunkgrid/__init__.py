"""Incremental checkpoints of huge keyed tables, arranged as a grid of chunks, on Spark."""
