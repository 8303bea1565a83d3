"""Operators of the cleaning engine."""
