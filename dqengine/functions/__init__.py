"""Functions of the cleaning engine."""
