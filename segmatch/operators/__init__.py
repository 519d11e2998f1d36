"""Executors: array kernels over chunks, and DataFrame joins."""
