"""Sources of the cleaning engine."""
