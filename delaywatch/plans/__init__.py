"""Relational work around the methods, as registered queries."""
