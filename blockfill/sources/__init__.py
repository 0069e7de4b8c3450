"""Readers, writers and the aligned panels built from the given tables."""
