"""Declarative data cleaning on DataFrames."""
