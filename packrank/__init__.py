"""Ranked packages of associated entities, found by keyword, on Spark."""
