"""Whole computations: engine, exact matching, privacy counts, workloads, measures."""
