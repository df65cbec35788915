"""Functions for users of SQL."""
