"""Readings from files and streams, and results to files."""
