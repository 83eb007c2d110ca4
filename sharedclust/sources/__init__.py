"""Readers, writers and the point views of the given tables."""
