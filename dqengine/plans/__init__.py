"""Plans of the cleaning engine."""
