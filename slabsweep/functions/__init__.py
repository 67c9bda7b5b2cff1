"""Functions for SQL and DataFrames."""
