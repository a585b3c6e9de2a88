"""Functions for use from SQL."""
