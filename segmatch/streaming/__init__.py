"""Structured Streaming forms of the search."""
