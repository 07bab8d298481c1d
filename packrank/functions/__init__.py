"""Scoring functions and scalar functions."""
