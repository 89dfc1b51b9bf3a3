"""Readers, writers and workload generation."""
