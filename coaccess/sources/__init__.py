"""Readers, writers and the workloads built from the given tables."""
