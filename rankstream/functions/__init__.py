"""Functions for columns and SQL."""
