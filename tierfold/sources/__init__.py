"""Readers, writers and the workloads over the given tables."""
