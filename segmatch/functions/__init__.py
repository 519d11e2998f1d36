"""Aggregates over segments, with optional index and lookup."""
