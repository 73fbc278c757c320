"""Errors, space, times and workloads."""
