"""Logical rewrites, statistics, cost model and optimizer."""
