"""Readers, vector sets built from the given tables, and the two-store layout."""
