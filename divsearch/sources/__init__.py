"""Vectors from tables, text, events and seeded generators; index files."""
