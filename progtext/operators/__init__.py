"""Exact and approximate term-frequency operators."""
