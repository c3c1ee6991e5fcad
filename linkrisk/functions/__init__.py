"""Functions for SQL and for columns."""
