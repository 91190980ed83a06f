"""Functions for use inside expressions and SQL."""
