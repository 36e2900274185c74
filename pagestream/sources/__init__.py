"""Readers, writers, declared schemas and the streams derived from the given tables."""
