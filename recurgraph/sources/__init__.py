"""Readers, writers and workload graphs."""
