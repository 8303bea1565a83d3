"""Streaming of the cleaning engine."""
