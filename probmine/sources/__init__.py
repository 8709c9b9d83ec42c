"""Readers, writers, probability assigners and workload views."""
