"""Corpora on the given tables, and readers for foreign ones."""
