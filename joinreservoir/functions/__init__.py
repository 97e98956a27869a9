"""Functions for SQL and for grouped data."""
