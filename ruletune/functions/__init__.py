"""Similarity functions and token helpers."""
