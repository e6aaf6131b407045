"""Readers, writers and graph views over the given tables."""
